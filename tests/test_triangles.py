"""Toy graphs, invariants and directed modes."""

from itertools import combinations, product

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from hueweave.functions import colour, triplets
from hueweave.operators import cliques, derived, edges, local, measures, naive, placement, randomized, standard, verify, wedges

TOY = [(1, 2), (1, 5), (2, 5), (2, 3), (3, 5), (3, 4)]
FEW = settings(max_examples=6, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])


def graph(spark, pairs):
    return spark.createDataFrame([tuple(p) for p in pairs], "a long, b long") if pairs else spark.createDataFrame([], "a long, b long")


def triangles_of(pairs):
    e = {tuple(sorted(p)) for p in pairs if p[0] != p[1]}
    v = sorted({x for p in e for x in p})
    return sorted(t for t in combinations(v, 3) if all(s in e for s in combinations(t, 2)))


def rows(df):
    return sorted(tuple(r) for r in df.select("v1", "v2", "v3").collect())


def complete(n):
    return list(combinations(range(n), 2))


@pytest.mark.parametrize("collect", ["half", "fanout", "union", "induced", "multiset"])
@pytest.mark.parametrize("q", [1, 2, 3])
def test_toy_collect_variants(spark, collect, q):
    assert rows(randomized.enumerate_triangles(graph(spark, TOY), q, collect=collect)) == [(1, 2, 5), (2, 3, 5)]


@pytest.mark.parametrize("how", ["hash", "md5", "balanced"])
@pytest.mark.parametrize("method", ["join", "triplet_join", "kernel", "sides"])
def test_toy_colourings_and_local_methods(spark, how, method):
    assert rows(randomized.enumerate_triangles(graph(spark, TOY), 2, colouring=how, local_method=method)) == [(1, 2, 5), (2, 3, 5)]


def test_random_colour_needs_a_path(spark, tmp_path):
    with pytest.raises(ValueError):
        randomized.enumerate_triangles(graph(spark, TOY), 2, colouring="rand")
    assert rows(randomized.enumerate_triangles(graph(spark, TOY), 2, colouring="rand", path=f"file://{tmp_path}/c")) == [(1, 2, 5), (2, 3, 5)]


@pytest.mark.parametrize("pairs", [complete(7), [(0, i) for i in range(1, 9)], [(i, i + 1) for i in range(8)], [(0, 1), (1, 2), (2, 3), (3, 0)],
                                   [(a, b + 10) for a in range(4) for b in range(4)], []])
def test_shapes_all_methods(spark, pairs):
    e, want = graph(spark, pairs), triangles_of(pairs)
    for found in (standard.two_join(e), standard.three_join(e), standard.degree_ordered(e), standard.rebalanced(e), standard.rebalanced(e, "wedge_salt", heavy=2),
                  naive.vertex_triples(e), naive.neighbour_exchange(e), randomized.enumerate_triangles(e, 3)):
        assert rows(found) == want


def test_dirty_input(spark):
    big = 1 << 40
    dirty = [(1, 2), (2, 1), (2, 3), (1, 3), (1, 3), (4, 4), (None, 2), (3, None), (-5, big), (big, 2), (-5, 2)]
    assert rows(randomized.enumerate_triangles(graph(spark, dirty), 2)) == [(-5, 2, big), (1, 2, 3)]


def test_every_colour_pattern_has_one_owner(spark):
    pe = [(1, 2), (2, 3), (1, 3)]
    for c1, c2, c3 in product((1, 2), repeat=3):
        c = {1: c1, 2: c2, 3: c3}
        e = spark.createDataFrame([(a, b, c[a], c[b]) for a, b in pe], "i long, j long, i_colour int, j_colour int")
        got = local.join_cells(placement.collect_half(e, 2), 2).collect()
        assert [tuple(r) for r in got] == [(((c1 - 1) * 2 + c2 - 1) * 2 + c3, 1, 2, 3)]


def test_worked_example_owners(spark):
    c = {1: 1, 2: 1, 3: 2, 5: 2, 4: 1}
    e = spark.createDataFrame([(min(p), max(p), c[min(p)], c[max(p)]) for p in TOY], "i long, j long, i_colour int, j_colour int")
    assert sorted(tuple(r) for r in local.join_cells(placement.collect_half(e, 2), 2).collect()) == [(2, 1, 2, 5), (4, 2, 3, 5)]


def test_triplet_table(spark):
    got = [tuple(r) for r in triplets.table(spark, 2).orderBy("machine").collect()]
    assert got == [(n + 1, *c) for n, c in enumerate(product((1, 2), repeat=3))]
    m = spark.range(1, 28).select(F.col("id").cast("int").alias("m"))
    c1, c2, c3 = triplets.decode(F.col("m"), 3)
    assert m.where(triplets.cell_id(c1, c2, c3, 3) != F.col("m")).count() == 0


def test_colours_for():
    assert [triplets.colours_for(k) for k in (1, 8, 27, 1000)] == [1, 2, 3, 10]
    assert triplets.colours_for(26, strict=False) == 2
    with pytest.raises(ValueError):
        triplets.colours_for(9)
    with pytest.raises(ValueError):
        triplets.colours_for(0)


@FEW
@given(pairs=st.lists(st.tuples(st.integers(0, 12), st.integers(0, 12)), max_size=45), q=st.integers(1, 4), seed=st.integers(0, 99))
def test_random_graphs(spark, pairs, q, seed):
    e, want = graph(spark, pairs), triangles_of(pairs)
    found = randomized.enumerate_triangles(e, q, seed, with_cell=True)
    assert rows(found) == want
    half = edges.canonicalise(e)
    for method in ("join", "sides", "kernel"):
        assert rows(randomized.enumerate_triangles(half, q, seed, local_method=method, canonical=True)) == want
    sides = randomized.enumerate_triangles(e, q, seed, local_method="sides", with_cell=True)
    assert sorted(map(tuple, sides.collect())) == sorted(map(tuple, found.collect()))
    assert tuple(verify.owner_unique(found, q, seed).first()) == (len(want), 0, 0)
    half = edges.canonicalise(e)
    assert wedges.closed_triples(half).count() == 3 * len(want)
    assert wedges.wedges(half).count() == wedges.open_triads(half).count() + 3 * len(want)
    assert sum(r.support for r in derived.edge_support(half, found).collect()) == 3 * len(want)


@FEW
@given(pairs=st.lists(st.tuples(st.integers(0, 15), st.integers(0, 15)), min_size=1, max_size=60), q=st.integers(1, 5))
def test_replication_closed_forms(spark, pairs, q):
    half = edges.canonicalise(graph(spark, pairs))
    pe = placement.colour_edges_inline(half, q, 3)
    m, same = pe.count(), pe.where("i_colour = j_colour").count()
    for variant in ("union", "fanout", "half", "induced", "multiset"):
        assert randomized.cells(half, q, 3, collect=variant)[0].count() == measures.replication(variant, m, same, q)


def test_directed_modes(spark):
    up, down, transitive = [(1, 2), (2, 3), (3, 1)], [(1, 3), (3, 2), (2, 1)], [(1, 2), (2, 3), (1, 3)]
    for pairs, asc, cyc in ((up, [(1, 2, 3)], [(1, 2, 3)]), (down, [], [(1, 3, 2)]), (transitive, [], [])):
        for q in (1, 2, 3):
            e = graph(spark, pairs)
            assert rows(randomized.enumerate_triangles(e, q, mode="ascending_cycle")) == asc == rows(standard.two_join(e, "ascending_cycle"))
            assert rows(randomized.enumerate_triangles(e, q, mode="cycle")) == cyc == rows(standard.two_join(e, "cycle"))


def test_home_local_repeats(spark):
    e = graph(spark, complete(6))
    found = standard.home_local(e, 4, method="md5")
    assert rows(found.select("v1", "v2", "v3").distinct()) == triangles_of(complete(6))
    assert found.count() == 3 * len(triangles_of(complete(6)))


@pytest.mark.parametrize("most", [0, 40, 10_000])
def test_large_cells_are_split(spark, most):
    e = graph(spark, complete(14))
    cells, _ = randomized.cells(e, 2, 7)
    found = local.join_refined(cells, 2, most, 3)
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, local.join_cells(cells, 2).collect()))


def test_cliques(spark):
    e = graph(spark, complete(6) + [(5, 6)])
    for r, n in ((2, 16), (3, 20), (4, 15), (5, 6), (6, 1), (7, 0)):
        assert cliques.enumerate_cliques(e, r).count() == n
    got = cliques.enumerate_cliques(e, 4, 2, method="md5")
    assert sum(x.cliques for x in cliques.clique_cells(got, 4, 2, method="md5").collect()) == 15
    with pytest.raises(ValueError):
        cliques.enumerate_cliques(e, 1)


def test_clique_edges_go_to_cells(spark):
    """A hub's edges are dealt over cells, q^(r-2) copies for each pair of sides."""
    half = edges.canonicalise(graph(spark, [(0, i) for i in range(1, 101)]))
    got = cliques.side(half, 0, 1, 4, 2).groupBy("u", "cell").count().collect()
    assert sum(r["count"] for r in got) == 4 * 100 and len(got) == 8 and max(r["count"] for r in got) < 75
    assert cliques.side(half, 1, 3, 4, 3).count() == 9 * 100


def test_balanced_colour_sizes(spark):
    sizes = [r["count"] for r in colour.balanced_colour(spark.range(1000).toDF("i"), 7).groupBy("colour").count().collect()]
    assert sum(sizes) == 1000 and max(sizes) - min(sizes) <= 1 and len(sizes) == 7


def test_pure_colours_are_even(spark):
    v = spark.range(20000)
    for f in (colour.hash_colour, colour.md5_colour):
        sizes = [r["count"] for r in v.groupBy(f(F.col("id"), 4).alias("c")).count().collect()]
        assert max(abs(s - 5000) for s in sizes) < 5 * 61.3


def test_cells_keep_zeros_and_shares(spark):
    got = measures.triangles_per_cell(randomized.enumerate_triangles(graph(spark, TOY), 3, with_cell=True), 3)
    assert got.count() == 27 and got.agg(F.sum("triangles")).first()[0] == 2
    empty = measures.triangles_per_cell(randomized.enumerate_triangles(graph(spark, []), 2, with_cell=True), 2)
    assert [r.share for r in empty.collect()] == [0.0] * 8


def test_diff_sees_everything(spark):
    a = spark.createDataFrame([(1, 2, 3), (1, 2, 3), (2, 3, 4)], "v1 long, v2 long, v3 long")
    b = spark.createDataFrame([(1, 2, 3), (5, 6, 7)], "v1 long, v2 long, v3 long")
    assert verify.diff(a, b).first().asDict() == {"n_a": 3, "n_b": 2, "missing": 1, "extra": 1, "dup_a": 1, "dup_b": 0}


def test_bounds():
    assert measures.linear_regime(3_997_000, 34_681_000, 8) and not measures.linear_regime(1_402_000, 2_777_000, 8)
    assert measures.edge_bound(10, 800, 8) == pytest.approx(200)
    assert measures.triangle_bound(4, 100, 8) == pytest.approx(125)
    assert measures.expected_cell_edges(400, 2) == 300 and measures.expected_cell_edges(400, 2, True) == 200
    s = measures.speedup({1: 8.0, 8: 2.0})
    assert s[8] == {"speedup": 4.0, "efficiency": 0.5}


def test_refusals(spark):
    with pytest.raises(ValueError):
        edges.adjacency_matrix(graph(spark, [(i, i + 1) for i in range(30)]), most=10)
    with pytest.raises(ValueError):
        naive.vertex_triples(graph(spark, [(i, i + 1) for i in range(30)]), most=10)
    with pytest.raises(ValueError):
        randomized.enumerate_triangles(graph(spark, TOY), 2, mode="sideways")
    with pytest.raises(ValueError):
        randomized.enumerate_triangles(graph(spark, TOY), 2, collect="union", local_method="kernel")
