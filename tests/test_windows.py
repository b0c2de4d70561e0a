"""Windowed triangles of groups without their pairs."""

import numpy as np
import pytest

from hueweave import catalog
from hueweave.streaming import incremental


@pytest.mark.parametrize("held", [1, 40, 1 << 26])
def test_bits_equal_brute_force(monkeypatch, held):
    monkeypatch.setattr(incremental, "HELD", held)
    rng = np.random.default_rng(3)
    g, m = rng.integers(0, 9, 120), rng.integers(0, 40, 120) * 7 - 100
    names = np.unique(m)
    a = np.array([[x != y and bool(set(g[m == x]) & set(g[m == y])) for y in names] for x in names], int)
    assert incremental._group_triangles(g, m) == np.trace(a @ a @ a) // 6


@pytest.mark.parametrize("groups, pairs", [(1, 1), (5, 7), (20, 1 << 19), (24, 1000)])
def test_table_of_sets_equals_bits(monkeypatch, groups, pairs):
    monkeypatch.setattr(incremental, "PAIRS", pairs)
    rng = np.random.default_rng(groups)
    g, m = rng.integers(0, groups, 1500) * 3600, rng.integers(0, 700, 1500) * 7 - 100
    g, m = np.concatenate([g, np.arange(groups) * 3600]), np.concatenate([m, np.arange(groups)])
    code, names = np.unique(g, return_inverse=True)[1], np.unique(m, return_inverse=True)
    want = incremental._by_bits(code, names[1], len(names[0]))
    assert incremental._by_table(code, names[1], len(names[0])) == want == incremental._group_triangles(g, m)


def test_a_crowded_day_takes_no_row_of_bits(monkeypatch):
    monkeypatch.setattr(incremental, "_by_bits", None)
    n = 30_000
    got = incremental._group_triangles(np.concatenate([np.zeros(n, int), [1]]), np.concatenate([np.arange(n), [n]]))
    assert got == n * (n - 1) * (n - 2) // 6


@pytest.mark.parametrize("name", ["event_window_triangles", "event_sliding_triangles"])
def test_no_pairs_are_formed(spark, name):
    assert "Join" not in catalog.queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
