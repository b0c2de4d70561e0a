"""Packed cells: same triangles as the joins, whatever the size of a cell, and queries that hold no cell as rows."""

import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from hueweave import catalog
from hueweave.operators import cliques, packed, randomized, standard
from hueweave.sources import graphs

SMALL = "/root/testdata/sf0.001"


def joins(df) -> bool:
    """Whether a plan builds sides in memory, or sorts paths, behind its collection by cell."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return "Join" in plan


@pytest.mark.parametrize("most", [None, 300])
def test_packed_equals_joins(spark, most):
    e = graphs.customer_month(spark, "/root/testdata/sf0.001").localCheckpoint()
    want = Counter(tuple(r) for r in standard.two_join(e).collect())
    twice = e.unionByName(e)
    rows = packed.found(twice, 2, 7, "md5", most=most, tasks=5).collect()
    assert Counter(tuple(r)[1:] for r in rows) == want
    owners = Counter(r.machine for r in randomized.enumerate_triangles(e, 2, 7, "md5", with_cell=True).collect())
    assert Counter(r.machine for r in rows) == owners == Counter({r.machine: r.n for r in packed.found(twice, 2, 7, "md5", "cells", most).collect()})
    assert {r.i: r.n for r in packed.found(twice, 2, 7, "md5", "vertices", most).collect()} == Counter(i for t in want for i in t)


@pytest.mark.parametrize("most", [None, 500])
def test_parts_equal_joins_with_fewer_copies(spark, most):
    e = graphs.trade_tripartite(spark, SMALL).localCheckpoint()
    want = Counter(r.machine for r in randomized.enumerate_triangles(e, 2, 7, "md5", with_cell=True).collect())
    assert {r.machine: r.n for r in packed.found(e, 2, 7, "md5", "cells", most, parts=(4, 3)).collect()} == want
    assert packed.shades(108_000_000, 2, parts=True) * 2 == 4 and packed.shades(108_000_000, 2) * 2 == 10
    copies = lambda plan: sum(map(len, plan.targets().values())) / len(plan.targets())
    assert copies(packed._Plan(4, 64, 3)) == 4 < copies(packed._Plan(10, 220))
    assert copies(packed._Plan(4, 16, 3)) == 3  # cells of a task share lists


@pytest.mark.parametrize("most", [None, 300])
def test_groups_need_no_edges_as_rows(spark, most, monkeypatch):
    rows = [(g, g * 7 % 40 + k) for g in range(-30, 30) for k in range(g % 9)] + [(100, k) for k in range(-20, 120)] + [(None, 1), (5, None)]
    groups = spark.createDataFrame(rows * 2, "g long, i long")
    e = spark.createDataFrame(sorted({(a, b) for g, a in rows for h, b in rows if g == h and None not in (g, a, b) and a < b}), "u long, v long")
    want = Counter(r.machine for r in randomized.enumerate_triangles(e, 2, 7, "md5", with_cell=True).collect())
    monkeypatch.setattr(packed, "kept", None)  # no edge is written
    assert {r.machine: r.n for r in packed.found_in_groups(groups, "g", "i", 2, 7, "md5", "cells", most).collect()} == want
    assert packed.found_in_groups(groups.where("g > 200"), "g", "i", 2).count() == 0


def test_few_partitions_leave_groups_in_small_tasks(spark, monkeypatch):
    tasks = lambda: re.findall(r"RepartitionByExpression \[g#\d+L?\],? ?(\d*)", catalog.queries()["tri_per_cell_large"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString())
    assert tasks() == [""]  # the session's partitions
    monkeypatch.setattr(packed, "GROUP_ROWS", 500)
    assert tasks() == [str(-(-spark.read.parquet(f"{SMALL}/lineitem.parquet").count() // 500))]


def test_large_per_cell_query_writes_no_edges(spark, monkeypatch):
    monkeypatch.setattr(packed, "kept", None)
    plan = catalog.queries()["tri_per_cell_large"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Inner" not in plan and plan.count("MapInArrow") == 2  # packed from the groups' rows, then counted


def test_groups_are_cut_where_they_end():
    g = np.repeat(np.arange(7), [1, 5, 2, 9, 1, 1, 4])
    i, k = np.arange(len(g)) % 100, np.zeros(len(g), np.int32)
    want = sorted((int(a), int(b)) for a in range(len(g)) for b in range(a + 1, len(g)) if g[a] == g[b])
    for size in range(1, len(g) + 1):
        whole = pa.RecordBatch.from_arrays([pa.array(c) for c in (g, i, k)], names=["g", "i", "k"])
        got = [(int(a), int(b)) for u, v, *_ in packed._pairs(whole.slice(n, size) for n in range(0, len(g), size)) for a, b in zip(u, v)]
        assert sorted(got) == want


@pytest.mark.parametrize("low", [-3, 0, 1 << 40])
def test_ids_of_a_cell_take_four_bytes(low):
    x, y = packed._less(max(0, low), np.array([low, low + 5]), np.array([low + 7, low + 2]))
    assert x.dtype == (np.int64 if low < 0 else np.int32) and (x.astype(np.int64) + max(0, low)).tolist() == [low, low + 5] and (y.astype(np.int64) + max(0, low)).tolist() == [low + 7, low + 2]


def test_neighbouring_cells_share_a_task():
    m, s = 72_000_000, 8
    plan = packed._Plan(s, -(-m * s // packed.TASK_EDGES))
    assert sum(map(len, plan.targets().values())) < 0.8 * 3 * len(plan.cells) and plan.tasks > 30
    assert sorted(c for k in range(plan.tasks) for c in plan.of_task(k)) == plan.cells


@pytest.mark.parametrize("low", [0, 1 << 50])
def test_packing_keeps_edges(low):
    rng = np.random.default_rng(1)
    pair, x, y = rng.integers(0, 3, 5000), rng.integers(0, 1 << 12, 5000) * (1 + low) + low, rng.integers(-low - 1, 1 << 40, 5000)
    p, a, b = packed._ordered(np.tile(pair, 2), np.tile(x, 2), np.tile(y, 2))
    assert list(zip(p.tolist(), a.tolist(), b.tolist())) == sorted(set(zip(pair.tolist(), x.tolist(), y.tolist())))
    one = p == 1
    got = packed.unpack(*packed.pack(a[one], b[one]))
    assert (got[0] == a[one]).all() and (got[1] == b[one]).all()


@pytest.mark.parametrize("marks", [1, 1 << 24])
def test_kernel_by_table_and_by_search(monkeypatch, marks):
    monkeypatch.setattr(packed, "MARKS", marks)
    n = 60
    x, y = (a.astype(np.int64) for a in np.triu_indices(n, 1))
    got = [c for c in packed._cell((0, 0, 0), lambda lo, hi: (x, y), 1, 1, "rows")]
    assert sum(len(c[0]) for c in got) == n * (n - 1) * (n - 2) // 6


@pytest.mark.parametrize("name", ["imbalance_summary", "tri_per_cell_large", "tri_per_cell_hubs"])
def test_per_cell_queries_hold_no_cell_as_rows(spark, name):
    plan = catalog.queries()[name](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "[machine" in plan and "LeftSemi" not in plan


@pytest.mark.parametrize("name", ["tri_skewed", "tri_geometric"])
def test_listing_queries_hold_no_cell_as_rows(spark, name):
    plan = catalog.queries()[name](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "LeftSemi" not in plan


def test_count_makes_no_triangle_a_row(spark):
    plan = catalog.queries()["tri_count"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "v3" not in plan


def test_vertex_counts_make_no_triangle_a_row(spark):
    plan = catalog.queries()["tri_dense"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "v3" not in plan and "Generate" not in plan


def test_existence_needs_no_triangle_rows(spark):
    plan = catalog.queries()["tri_exists"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "v3" not in plan


def test_many_small_cells_take_few_tasks(spark):
    e = graphs.customer_month(spark, "/root/testdata/sf0.01").localCheckpoint()
    found = randomized.enumerate_triangles(e, 1, local_method="kernel", canonical=True, most_rows=500)
    assert found.rdd.getNumPartitions() <= packed.LEAST_TASKS
    assert Counter(tuple(r) for r in found.collect()) == Counter(tuple(r) for r in standard.two_join(e).collect())


def test_only_edges_of_enough_triangles_go_to_clique_cells(spark):
    e = spark.createDataFrame([(a, b) for b in range(5) for a in range(b)] + [(0, n) for n in range(5, 40)] + [(4, 5)], "u long, v long")
    assert sorted(map(tuple, cliques.supported(e, 2).collect())) == sorted((a, b) for b in range(5) for a in range(b))
    assert cliques.enumerate_cliques(e, 4).count() == 5
