"""Graphs of groups by classes of twins against brute force over pairs."""

from itertools import combinations

import numpy as np
import pytest

from hueweave import catalog
from hueweave.operators import naive, twins
from hueweave.sources import graphs


def brute(rows):
    """Neighbours of every item that shares a group with another."""
    near = {}
    for g in {g for g, _ in rows}:
        items = {i for h, i in rows if h == g}
        for i in items:
            near.setdefault(i, set()).update(items - {i})
    return {i: n for i, n in near.items() if n}


def some_rows(seed, groups=25, items=90, n=220):
    rng = np.random.default_rng(seed)
    rows = [(f"g{g}", int(i) * 7 - 100) for g, i in zip(rng.integers(0, groups, n), rng.integers(0, items, n))]
    copies = [("all", int(i)) for i in range(1000, 1400)] + [(f"h{k}", int(i)) for k in range(3) for i in range(1000 + k * 90, 1150 + k * 90)]
    return [*rows, *copies, *rows[:20], ("alone", 5000)]


@pytest.mark.parametrize("most_rows, words, pairs, long", [(None, 1 << 17, 1 << 17, 256), (3, 8, 1, 2), (7, 40, 50, 10_000)])
def test_degrees_and_triangles_equal_brute_force(spark, monkeypatch, most_rows, words, pairs, long):
    for name, value in (("WORDS", words), ("PAIRS", pairs), ("LONG", long), ("MOST_BLOCKS", 5)):
        monkeypatch.setattr(twins, name, value)
    rows = some_rows(most_rows or 1)
    near = brute(rows)
    df = spark.createDataFrame([*rows, (None, 3), ("all", None)], "g string, i long")
    got = {r["i"]: tuple(r)[1:] for r in twins.degrees(df, "g", "i", 1009, most_rows).collect()}
    assert got == {i: (sum(x < i for x in n), sum(x > i for x in n), sum(i * x % 1009 for x in n if x > i)) for i, n in near.items()}
    want = {}
    for i, n in near.items():
        found = [(x, y) for x in n if x > i for y in near[x] & n if y > x]
        if found:
            want[i] = (len(found), sum(x for x, _ in found), sum(y for _, y in found))
    assert {r["v1"]: tuple(r)[1:] for r in twins.triangles(df, "g", "i", most_rows).collect()} == want


@pytest.mark.parametrize("most_rows, cells", [(None, 1 << 20), (3, 1), (20, 3000)])
def test_cliques_of_four_equal_brute_force(spark, monkeypatch, most_rows, cells):
    monkeypatch.setattr(twins, "CELLS", cells)
    rows = [(g, i) for g, i in some_rows(4, n=300) if i < 1000 or i % 9 == 0]
    near, want = brute(rows), {}
    for i, n in near.items():
        later = [x for x in sorted(n) if x > i]
        count = sum(len([z for z in near[x] & near[y] & n if z > y]) for x in later for y in later if y > x and y in near[x])
        if count:
            want[i] = count
    df = spark.createDataFrame([*rows, (None, 3), ("all", None)], "g string, i long")
    assert {r["m1"]: r["cliques"] for r in twins.cliques4(df, "g", "i", most_rows).collect()} == want


def one_block(spark, rows):
    """All classes as a block of this process."""
    sent = twins._near_blocks(spark.createDataFrame(rows, "g string, i long"), "g", "i", 100_000)[0].toArrow().to_batches()
    return twins._Near([(r["n"], r["body"]) for b in twins._packer([[0]] * 64)(iter(sent)) for r in b.to_pylist()])


def cliques_of(block):
    return {i: n for found in twins._cliques(block) for i, n in zip(*(x.tolist() for x in found))}


@pytest.mark.parametrize("seed, hot, cells", [(1, 2, 1 << 20), (2, 2, 1), (3, 14, 5000), (4, 1 << 20, 1 << 20)])
def test_cliques_of_four_with_hot_groups_equal_brute_force(spark, monkeypatch, seed, hot, cells):
    monkeypatch.setattr(twins, "HOT", hot)
    monkeypatch.setattr(twins, "CELLS", cells)
    rng = np.random.default_rng(seed)
    rows = {(f"g{g}", int(i)) for g, i in zip(rng.integers(0, 12, 260) ** 2 // 12, rng.permutation(300)[:260] % 130)}
    rows |= {(f"s{g}", int(i)) for g, i in zip(rng.integers(0, 60, 160), rng.integers(0, 130, 160))} | {("s1", 200 + k) for k in range(5)}
    near, want = brute(rows), {}
    for i, n in near.items():
        later = [x for x in n if x > i]
        count = sum(len([z for z in near[x] & near[y] & n if z > y]) for x in later for y in later if y > x and y in near[x])
        if count:
            want[i] = count
    assert cliques_of(one_block(spark, sorted(rows))) == want


def test_classes_of_a_hot_group_are_not_compared(spark, monkeypatch):
    looked, around, counted = [], twins._Near.around, twins.weighted_triangles
    monkeypatch.setattr(twins._Near, "around", lambda self, c: looked.append(len(x := around(self, c))) or x)
    monkeypatch.setattr(twins, "weighted_triangles", lambda near, weight: looked.append(len(near)) or counted(near, weight))
    rows = [r for i in range(300) for r in (("hot", i), (f"own{i}", i), (f"own{i}", 1000 + i))]  # 300 classes, each with a line of its own
    got = cliques_of(one_block(spark, rows))
    assert got == {i: k * (k - 1) * (k - 2) // 6 for i in range(297) for k in [299 - i]}
    assert max(looked) < 10


@pytest.mark.parametrize("most_rows, cells", [(1, 1 << 20), (9, 50)])
def test_listed_triangles_equal_brute_force(spark, monkeypatch, most_rows, cells):
    monkeypatch.setattr(twins, "CELLS", cells)
    rows = [(g, i) for g, i in some_rows(5) if i < 1000 or i % 9 == 0]
    near = brute(rows)
    want = sorted((i, x, y) for i, n in near.items() for x in n if x > i for y in near[x] & n if y > x)
    df = spark.createDataFrame([*rows, (None, 3), ("all", None)], "g string, i long")
    assert sorted(map(tuple, twins.listed(df, "g", "i", most_rows).collect())) == want


@pytest.mark.parametrize("cells, pairs, batches", [(1 << 20, 1 << 17, 1), (1, 1, 1000)])
def test_few_triangles_of_many_items_travel_together(spark, monkeypatch, cells, pairs, batches):
    monkeypatch.setattr(twins, "CELLS", cells)
    monkeypatch.setattr(twins, "PAIRS", pairs)
    rows = [r for i in range(60) for r in ((f"own{i}", i), (f"own{i}", 1000 + i), (f"own{i}", 2000 + i), (f"own{i}", 5000))]  # 60 cliques of four that meet in one item
    block = one_block(spark, rows)
    shares = [list(twins._listed(block, share)) for share in range(twins.SHARES)]
    got = sorted(r for found in shares for f in found for r in zip(*(x.tolist() for x in f)))
    assert got == sorted(t for i in range(60) for q in [(i, 1000 + i, 2000 + i, 5000)] for t in combinations(q, 3))
    assert all(len(found) <= batches for found in shares)


def test_neighbour_exchange_in_groups_equals_the_one_over_edges(spark):
    rows = [(g, i) for g, i in some_rows(6) if i < 1000 or i % 40 == 0]
    near = brute(rows)
    e = spark.createDataFrame([(i, x) for i, n in near.items() for x in n if i < x], "u long, v long")
    got = naive.neighbour_exchange_in_groups(spark.createDataFrame(rows, "g string, i long"), "g", "i")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, naive.neighbour_exchange(e).collect()))


def test_exchange_over_pages_calls_its_operator(spark, monkeypatch):
    called, exchange = [], naive.neighbour_exchange_in_groups
    monkeypatch.setattr(naive, "neighbour_exchange_in_groups", lambda *a: called.append(a) or exchange(*a))
    assert catalog.queries()["tri_neighbour_exchange_web"](spark, "/root/testdata/sf0.001").count() == 26 and called


@pytest.mark.parametrize("name", ["tri_web", "tri_neighbour_exchange_web"])
def test_listing_forms_no_pairs(spark, monkeypatch, name):
    monkeypatch.setattr(graphs, "page_link", None)
    monkeypatch.setitem(graphs.BUILDERS, "page_link", None)
    assert catalog.queries()[name](spark, "/root/testdata/sf0.001").count() == 26


def test_nothing_shared(spark):
    df = spark.createDataFrame([("a", 1), ("b", 2), ("b", 2)], "g string, i long")
    assert twins.degrees(df, "g", "i").collect() == [] and twins.triangles(df, "g", "i").collect() == [] and twins.cliques4(df, "g", "i").collect() == []
    assert twins.profile(twins.degrees(df, "g", "i")).first().asDict() == {"n": 0, "m": 0, "max_deg": 0, "wedges": 0}


@pytest.mark.parametrize("name, graph", [("graph_doc_line_all", "doc_line_all"), ("graph_profile_docs_all", "doc_line_all"), ("planner_costs_docs_all", "doc_line_all"),
                                         ("tri_standard_docs_all", "doc_line_all"), ("clique4_docs_all", "doc_line_all"), ("planner_choice", "page_link"), ("graph_full_profile", "page_link")])
def test_no_pairs_are_formed(spark, monkeypatch, name, graph):
    def pairs(*_):
        raise AssertionError("pairs are formed")

    monkeypatch.setitem(graphs.BUILDERS, graph, pairs)
    assert catalog.queries()[name](spark, "/root/testdata/sf0.001").count()
