"""Layout and plans, sources, generators, streaming, planner, SQL front, and the registered queries."""

import os

import pytest
from pyspark.sql import functions as F

from hueweave import catalog, session, sqlfront
from hueweave.operators import edges, layout, local, measures, randomized, sizes, standard
from hueweave.plans import inspect, planner
from hueweave.sources import edge_list, generators, graphs
from hueweave.streaming import incremental

SMALL = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def month(spark):
    e = graphs.customer_month(spark, SMALL)
    return spark.createDataFrame([tuple(r) for r in e.collect()], "u long, v long")


def test_surrogate_keys_are_even(spark):
    for k, p in ((8, 8), (27, 8), (8, 3)):
        got = layout.surrogate_table(spark, k, p).select("machine", "mk", F.pmod(F.hash("mk"), F.lit(p)).alias("p")).collect()
        assert sorted(r.machine for r in got) == list(range(1, k + 1)) and len({r.mk for r in got}) == k
        assert all(r.p == (r.machine - 1) % p for r in got)


@pytest.mark.parametrize("name", ["tri_randomized", "tri_randomized_sides", "tri_randomized_kernel", "tri_randomized_k27", "tri_randomized_fanout", "tri_randomized_spill", "tri_directed_cycle"])
def test_registered_queries_add_no_exchange_inside_cells(spark, name):
    """The only exchanges behind the graph are the collections by cell, with the session's own settings."""
    with session.settings(spark, {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.enabled": "false"}):
        plan = catalog.queries()[name](spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("shufflepartitionidpassthrough")]
    assert "hashpartitioning" not in above
    assert 1 <= plan.count("shufflepartitionidpassthrough") <= 3
    for part in plan.split("shufflepartitionidpassthrough")[:-1]:
        # between a join and its collections there is no exchange by another key
        assert "Join" not in part.rsplit("hashpartitioning", 1)[-1] or "hashpartitioning" not in part.split("Join")[-1]


def test_waves_and_planned_runs(spark, month, tmp_path):
    want = rows(standard.two_join(month))
    path = f"file://{tmp_path}/waves"
    first = planner.run_waves(month, 3, 4, path)
    assert rows(first.select("v1", "v2", "v3")) == want and first.select("wave").distinct().count() > 1
    assert rows(planner.run_waves(month, 3, 4, path).select("v1", "v2", "v3")) == want  # finished rounds are not run again
    assert rows(planner.planned(month, 8)) == want


def test_cells_that_fit(spark, month):
    half = edges.canonicalise(month)
    for q in (1, 2, 3):
        cells, _ = randomized.cells(half, q)
        assert sizes.largest_cell(half, q) == cells.groupBy("machine").count().agg(F.max("count")).first()[0]
    q = sizes.fitting_q(half, 1, 200)
    assert q > 1 and sizes.largest_cell(half, q) <= 200
    assert rows(randomized.enumerate_triangles(half, 1, local_method="kernel", most_rows=200)) == rows(standard.two_join(half))
    with pytest.raises(ValueError):
        sizes.fitting_q(half, 1, 0)


def test_times_of_one_run(spark, month):
    got = measures.times_in_one_run(month, 2).collect()
    assert sum(r.triangles for r in got) == standard.two_join(month).count() and all(r.seconds > 0 for r in got)


def test_near_vectors_of_several_lengths(spark, tmp_path):
    vectors = [(1, [1.0, 0.0]), (2, [2.0, 0.1]), (3, [1.0, 0.0, 0.0]), (4, [3.0, 0.0, 0.1]), (5, [0.0, 0.0]), (6, [0.0, 1.0]), (7, None), (8, [])]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert rows(graphs.embedding_near(spark, str(tmp_path), 0.9)) == [(1, 2), (3, 4)]


def test_bucketed_cells_join_without_exchange(spark, month):
    cells, form = randomized.cells(month, 2, 7)
    table = layout.write_cells(cells, "cells_t", 8, 4)
    with session.settings(spark, {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.enabled": "false", session.CO_PARTITION: "false"}):
        found = local.join_cells(table, 2, form)
        assert inspect.exchanges(found) == 0
        assert rows(found.select("v1", "v2", "v3")) == rows(standard.two_join(month))
    spark.sql("DROP TABLE cells_t")


def test_fan_out_needs_no_broadcast_or_shuffle(spark, month):
    cells, _ = randomized.cells(month, 3, 7)
    pe = edges.canonicalise(month)
    assert inspect.exchanges(cells) == inspect.exchanges(pe) and inspect.broadcasts(cells) == 0 and inspect.python_nodes(cells) == 0


def test_filters_reach_the_scan(spark):
    df = spark.read.parquet(f"{SMALL}/lineitem.parquet").where("l_partkey > 10").select("l_orderkey")
    assert any("l_partkey" in f for f in inspect.pushed_filters(df))


@pytest.mark.parametrize("how", ["surrogate", "hash", "id", "range"])
def test_layouts_keep_rows(spark, month, how):
    cells, form = randomized.cells(month, 2, 7)
    assert layout.by_cell(cells, 8, 8, how).count() == cells.count()


def test_edges_twice(spark, month):
    a, b = layout.write_edges_twice(edges.canonicalise(month), "edges_t", 4)
    assert rows(standard.two_join_tables(a, b)) == rows(standard.two_join(month))
    spark.sql("DROP TABLE edges_t_1")
    spark.sql("DROP TABLE edges_t_2")


def test_edge_lists(spark, tmp_path):
    path = tmp_path / "g.txt"
    path.write_text("# comment\n% other\n1 2\n2\t3\n1,3,0.5\nx y\n\n7\n")
    assert rows(edge_list.read_edge_list(spark, str(path))) == [(1, 2), (1, 3), (2, 3)]
    assert rows(edge_list.malformed(spark, str(path))) == [("7",), ("x y",)]
    e = edge_list.read_edge_list(spark, str(path))
    edge_list.write_edge_list(e, f"file://{tmp_path}/out")
    assert rows(edge_list.read_edge_list(spark, f"file://{tmp_path}/out")) == rows(e)
    found = randomized.enumerate_triangles(e, 2, with_cell=True)
    edge_list.write_triangles(found, f"file://{tmp_path}/tri")
    assert rows(spark.read.parquet(f"file://{tmp_path}/tri").select("v1", "v2", "v3")) == [(1, 2, 3)]


def test_generators(spark):
    assert randomized.enumerate_triangles(generators.clique(spark, 12), 2).count() == 220
    assert randomized.enumerate_triangles(generators.star(spark, 12), 2).count() == 0
    a = generators.rmat(spark, 6)
    assert rows(a) == rows(generators.rmat(spark, 6)) and a.agg(F.max(F.greatest("i", "j"))).first()[0] < 64
    deg = {r.i: r["count"] for r in generators.linear(spark, 200).groupBy("i").count().collect()}
    assert deg[199] > deg[50] > deg.get(0, 0)


@pytest.mark.parametrize("parts", [2, 3])
def test_streaming_store_equals_batch(spark, month, tmp_path, parts):
    store = incremental.Store(spark, f"file://{tmp_path}/store{parts}")
    for n in range(parts):
        store.add(month.where(F.pmod(F.col("u") + F.col("v"), F.lit(parts)) == n), n)
    want = rows(standard.two_join(month))
    assert rows(store.triangles().select("v1", "v2", "v3")) == want
    store.add(month.where(F.pmod(F.col("u") + F.col("v"), F.lit(parts)) == parts - 1), parts - 1)
    assert rows(store.triangles().select("v1", "v2", "v3")) == want


def test_stream_of_files(spark, month, tmp_path):
    src = f"file://{tmp_path}/src"
    month.repartition(3).write.parquet(src)
    store = incremental.Store(spark, f"file://{tmp_path}/s")
    stream = spark.readStream.schema("u long, v long").option("maxFilesPerTrigger", 1).parquet(src)
    q = incremental.incremental(stream, store, f"file://{tmp_path}/cp").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert rows(store.triangles().select("v1", "v2", "v3")) == rows(standard.two_join(month))


def test_planner(spark, month):
    s = planner.stats(month)
    assert s.m == month.count()
    assert planner.choose(planner.Stats(1000, 10_000, 20_000, 30), 8).method == "standard"
    dense = planner.choose(planner.Stats(1000, 100_000, 30_000_000, 900), 8)
    assert dense.method == "randomized" and dense.q >= 2 and dense.rows_randomized < dense.rows_standard
    waves = [measures.timed(randomized.cells(month, 2)[0].where(planner.wave_filter(2, 2, w))) for w in (0, 1)]
    assert len(waves) == 2


def test_time_limit(spark):
    status, seconds = measures.run_with_limit(spark, lambda: spark.range(1 << 40).select(F.sha2(F.col("id").cast("string"), 512).alias("h")).where("h = 'x'"), 2.0)
    assert status == "stop" and seconds < 30
    assert measures.run_with_limit(spark, lambda: spark.range(10), 60)[0] == "done"


def test_cell_times(spark, month):
    got = measures.cell_times(month, 2)
    assert sum(n for _, _, n in got) == standard.two_join(month).count() and len(got) == 8


def test_sql_front(spark, month):
    sqlfront.register(spark, month)
    want = rows(standard.two_join(month))
    assert rows(spark.sql(sqlfront.STANDARD)) == want
    sqlfront.register(spark, month, 3)
    assert rows(spark.sql(sqlfront.randomized(3)).select("v1", "v2", "v3")) == want
    assert rows(spark.sql("SELECT * FROM cells_of_edge(1, 2, 2)")) == sorted({(((x - 1) * 2 + y - 1) * 2 + z,) for x in (1, 2) for y in (1, 2) for z in (1, 2) if (1, 2) in ((x, y), (y, z), (x, z))})


def test_directed_event_counts(spark):
    want = {"ascending_cycle": 425, "cycle": 871}
    arcs = graphs.event_next(spark, SMALL)
    assert {m: randomized.enumerate_triangles(arcs, 2, mode=m).count() for m in want} == want


@pytest.mark.parametrize("name", sorted(measures.EXPECTED))
def test_expected_counts(spark, name):
    e = edges.canonicalise(graphs.BUILDERS[name](spark, SMALL))
    assert measures.triangle_count(randomized.enumerate_triangles(e, 2)) == measures.expected_count(name, "0.001")


def test_measures_export(spark, tmp_path):
    table = measures.imbalance(spark.createDataFrame([(1, 4), (2, 0)], "machine int, triangles long"), "triangles")
    for kind in ("csv", "json"):
        edge_list.write_measures(table, f"file://{tmp_path}/{kind}", kind)
    assert spark.read.option("header", True).csv(f"file://{tmp_path}/csv").first()["gini"] == "0.5"
    assert spark.read.json(f"file://{tmp_path}/json").first()["max_over_mean"] == 2.0


def test_hot_lines_stay_in_the_whole_graph(spark, tmp_path):
    hot, pair = "a license line that very many documents have", "a line of at least twenty signs of two documents"
    docs = [(i, f"text {i}\n{hot}" if i < 70 else f"{hot[:5]}\n{pair}") for i in range(72)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    pairs = lambda df: {tuple(r) for r in df.collect()}
    assert pairs(graphs.doc_line_all(spark, str(tmp_path))) == {(u, v) for v in range(70) for u in range(v)} | {(70, 71)}
    assert pairs(graphs.doc_line(spark, str(tmp_path))) == {(70, 71)}
    got = catalog.queries()["tri_randomized_kernel_docs_all"](spark, str(tmp_path))
    assert got.selectExpr("sum(triangles)").first()[0] == 70 * 69 * 68 // 6


@pytest.mark.parametrize("name", sorted(n for n in catalog.queries() if n.endswith("_all") and n != "clique4_docs_all"))
def test_whole_line_graph_equals_duckdb_with_hot_lines(spark, oracle, same_rows, name):
    same_rows(catalog.queries()[name](spark, "/root/testdata/sf0.01"), oracle(catalog.oracle_sql()[name], "/root/testdata/sf0.01"))


@pytest.mark.parametrize("name", sorted(catalog.queries()))
def test_query_equals_duckdb(spark, oracle, same_rows, name):
    same_rows(catalog.queries()[name](spark, SMALL), oracle(catalog.oracle_sql()[name]))


def test_entry_module(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 8
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert os.path.exists("/root/testdata/sf0.001")
