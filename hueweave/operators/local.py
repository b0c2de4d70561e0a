"""Triangles inside cells.  Every join has the cell as a key, so nothing leaves a cell.

Rows laid out by cell (``layout.by_cell``) meet in hash joins without an exchange: the sides of a cell are built in
memory and its paths stream past them, neither sorted nor written.  A cell's sides must fit in a task's memory, and
``sizes.fitting_q`` chooses the colours for that; with SPILLING as hint the sides are sorted instead, in the same
partitions, and may be larger than memory.

The forms say how rows were collected: ``half`` (ascending edges for three sides), ``full`` (descending arcs
close), ``cycle`` (directed, any second side), ``induced`` and ``multiset``.  A row may serve a side only if
its colours are the cell's colours there; a triangle is then formed in the one cell that equals its
colours.  In the induced and multiset forms the owner is tested on the triangle instead.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.colour import PURE
from ..functions.triplets import cell_id, decode
from . import layout
from .placement import collect_side

OUT = ["v1", "v2", "v3"]
#: Join hints for the sides of a cell: built in memory, or sorted, which spills.
IN_MEMORY, SPILLING = "shuffle_hash", "merge"


def _keys(cells: DataFrame) -> list[str]:
    return ["mk", "machine"] if "mk" in cells.columns else ["machine"]


def _sides(cells: DataFrame, q: int, form: str, triplet_table: DataFrame | None):
    """(first side, second side, third side, whether the third is a descending arc)."""
    keys = _keys(cells)
    if form in ("induced", "multiset"):
        rows = cells.select(*keys, "i", "j", "i_colour", "j_colour")
        return rows, rows, rows, False
    if triplet_table is not None:
        cells = cells.join(triplet_table, "machine")  # q^3 rows: shipped while that is small
        c1, c2, c3 = (F.col(c) for c in ("c1", "c2", "c3"))
    else:
        c1, c2, c3 = decode(F.col("machine"), q)
    up, down = F.col("i") < F.col("j"), F.col("i") > F.col("j")
    at = lambda x, y: (F.col("i_colour") == x) & (F.col("j_colour") == y)
    back = form in ("full", "cycle")
    pick = lambda cond: cells.where(cond).select(*keys, "i", "j", "i_colour", "j_colour")
    second = at(c2, c3) if form == "cycle" else at(c2, c3) & up
    return pick(at(c1, c2) & up), pick(second), pick(at(c3, c1) & down if back else at(c1, c3) & up), back


def _rename(df: DataFrame, a: str, b: str, ca: str, cb: str) -> DataFrame:
    return df.select(*_keys(df), F.col("i").alias(a), F.col("j").alias(b), F.col("i_colour").alias(ca), F.col("j_colour").alias(cb))


def cell_wedges(cells: DataFrame, q: int, form: str = "half", triplet_table: DataFrame | None = None, hint: str = IN_MEMORY) -> DataFrame:
    """Paths v1 - v2 - v3 in each cell that could be closed there."""
    one, two, _, _ = _sides(cells, q, form, triplet_table)
    keys = _keys(cells)
    left = _rename(one, "v1", "v2", "k1", "k2")
    right = _rename(two, "v2", "v3", "k2b", "k3").drop("k2b").hint(hint)
    paths = left.join(right, [*keys, "v2"])
    return (paths.where("v3 > v1 AND v3 <> v2") if form == "cycle" else paths).select(*keys, *OUT, "k1", "k2", "k3")


def close_wedges(paths: DataFrame, cells: DataFrame, q: int, form: str = "half", triplet_table: DataFrame | None = None, hint: str = IN_MEMORY) -> DataFrame:
    """Paths whose third side is in the cell."""
    _, _, three, back = _sides(cells, q, form, triplet_table)
    keys = _keys(cells)
    side = three.select(*keys, F.col("j" if back else "i").alias("v1"), F.col("i" if back else "j").alias("v3"))
    return paths.join(side.hint(hint), [*keys, "v1", "v3"], "left_semi")


def join_cells(cells: DataFrame, q: int, form: str = "half", triplet_table: DataFrame | None = None, hint: str = IN_MEMORY) -> DataFrame:
    """(machine, v1, v2, v3): every triangle once, in the cell that owns it."""
    found = close_wedges(cell_wedges(cells, q, form, triplet_table, hint), cells, q, form, triplet_table, hint)
    if form == "induced":
        found = found.where(cell_id(F.col("k1"), F.col("k2"), F.col("k3"), q) == F.col("machine"))
    elif form == "multiset":
        k = F.array_sort(F.array("k1", "k2", "k3"))
        found = found.where(cell_id(k[0], k[1], k[2], q) == F.col("machine"))
    return found.select("machine", *OUT)


def join_sides(pe: DataFrame, q: int, partitions: int | None = None, only: Column | None = None, hint: str = IN_MEMORY) -> DataFrame:
    """(machine, v1, v2, v3) of a coloured half-edge table whose sides are collected one by one.

    The same result as the half form; a side is copied q times, to the cells that use it as this side, where
    the common cell table holds 3q - 2 copies and is then read once for each side.  The three collections are the
    plan's only exchanges.  ``only`` is a condition on ``machine`` that keeps some of the cells."""
    of_cells = lambda side: side if only is None else side.where(only)
    one, two, three = (layout.by_cell(of_cells(collect_side(pe, q, n)), q ** 3, partitions) for n in (1, 2, 3))
    paths = one.select("machine", F.col("i").alias("v1"), F.col("j").alias("v2")).join(
        two.select("machine", F.col("i").alias("v2"), F.col("j").alias("v3")).hint(hint), ["machine", "v2"]).select("machine", *OUT)
    side = three.select("machine", F.col("i").alias("v1"), F.col("j").alias("v3")).hint(hint)
    return paths.join(side, ["machine", "v1", "v3"], "left_semi").select("machine", *OUT)


def join_refined(cells: DataFrame, q: int, most_rows: int, q2: int = 2, seed2: int = 1009, method: str = "hash") -> DataFrame:
    """The half form with cells of more than ``most_rows`` rows split by a second, independent colouring.

    Inside a large cell every side is sent on to q2 of its q2^3 sub-cells, by the rule that sends edges to
    cells; the list of large cells has q^3 rows at most, and Spark ships it while that is small.
    """
    large = cells.groupBy("machine").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most_rows).select("machine")
    small = join_cells(cells.join(large, "machine", "left_anti"), q)
    sides = _sides(cells.join(large, "machine", "left_semi"), q, "half", None)[:3]

    def sub(n: int, a: str, b: str) -> DataFrame:
        pe = sides[n - 1].select("machine", "i", "j", PURE[method](F.col("i"), q2, seed2).alias("i_colour"), PURE[method](F.col("j"), q2, seed2).alias("j_colour"))
        return collect_side(pe.withColumnRenamed("machine", "cell"), q2, n, "cell").select("cell", F.col("machine").alias("sub"), F.col("i").alias(a), F.col("j").alias(b))

    paths = sub(1, "v1", "v2").join(sub(2, "v2", "v3"), ["cell", "sub", "v2"])
    split = paths.join(sub(3, "v1", "v3"), ["cell", "sub", "v1", "v3"], "left_semi")
    return small.unionByName(split.select(F.col("cell").alias("machine"), *OUT))


#: Paths that the kernel holds at once; partitions at most, where none are asked for.
PATHS, MOST_PARTITIONS = 1_000_000, 512


def _cell_triangles(i: np.ndarray, j: np.ndarray, pair: np.ndarray, machine: int, q: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Triangles of one cell, in chunks.  For every first side the shorter of the two lists that could hold the third
    vertex is read and looked up in the other, so a hub costs no more than its neighbours' lists."""
    m = machine - 1
    c1, c2, c3 = m // (q * q), m // q % q, m % q
    names, codes = np.unique(np.concatenate([i, j]), return_inverse=True)
    n = len(names)
    key = codes[: len(i)] * n + codes[len(i):]
    first, second, third = (np.sort(key[pair == a * q + b]) for a, b in ((c1, c2), (c2, c3), (c1, c3)))
    x, y = first // n, first % n
    begin2, begin3 = (np.searchsorted(k, np.arange(n + 1) * n) for k in (second, third))
    from_y, from_x = begin2[y + 1] - begin2[y], begin3[x + 1] - begin3[x]
    some = (from_y > 0) & (from_x > 0)
    for use, begin, count, lists, other, closing in ((some & (from_y <= from_x), begin2[y], from_y, second, x, third),
                                                     (some & (from_y > from_x), begin3[x], from_x, third, y, second)):
        at = np.flatnonzero(use)
        ends, start = np.cumsum(count[at]), 0
        while start < len(at):
            end = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + PATHS)))
            part, start = at[start:end], end
            size = count[part]
            z = lists[np.arange(size.sum()) + np.repeat(begin[part] - np.cumsum(size) + size, size)] % n
            want = np.repeat(other[part] * n, size) + z
            place = np.searchsorted(closing, want)
            place[place == len(closing)] = 0
            found = np.flatnonzero(closing[place] == want)
            side = np.repeat(part, size)[found]
            yield names[x[side]], names[y[side]], names[z[found]]


def kernel_cells(cells: DataFrame, q: int, partitions: int | None = None, timed: bool = False) -> DataFrame:
    """The half form by a numpy kernel: one exchange by cell, no sort, no path is written.

    A task holds its cells' edges in memory; ``sizes.largest_cell`` gives the size of the largest in advance.
    With ``timed`` the rows are (machine, seconds, triangles) instead.
    """
    pair = ((F.col("i_colour") - 1) * q + F.col("j_colour") - 1).cast("int").alias("pair")
    rows = layout.by_cell(cells.select("machine", "i", "j", pair), q ** 3, partitions or min(q ** 3, MOST_PARTITIONS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        machine, i, j, kind = (np.concatenate([b.column(c).to_numpy() for b in held]) for c in ("machine", "i", "j", "pair"))
        held.clear()
        order = np.argsort(machine, kind="stable")
        machine, i, j, kind = machine[order], i[order], j[order], kind[order]
        cuts = np.flatnonzero(np.diff(machine, prepend=machine[0] - 1, append=machine[-1] + 1))
        for a, b in zip(cuts[:-1], cuts[1:]):
            m, own = machine[a], slice(a, b)
            if timed:
                start = time.perf_counter()
                n = sum(len(f[0]) for f in _cell_triangles(i[own], j[own], kind[own], int(m), q))
                yield pa.RecordBatch.from_arrays([pa.array([m], pa.int32()), pa.array([time.perf_counter() - start]), pa.array([n])], names=["machine", "seconds", "triangles"])
                continue
            for found in _cell_triangles(i[own], j[own], kind[own], int(m), q):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found[0]), m, np.int32)), *map(pa.array, found)], names=["machine", *OUT])

    return rows.mapInArrow(run, "machine int, seconds double, triangles long" if timed else "machine int, v1 long, v2 long, v3 long")


def enumerate_cell(cells: DataFrame, machine: int, q: int, form: str = "half") -> DataFrame:
    """Triangles of one cell only; on a bucketed table the filter reads its bucket alone."""
    return join_cells(cells.where(F.col("machine") == machine), q, form)


def sorted_output(triangles: DataFrame) -> DataFrame:
    """Ordered by vertices inside each partition, without a shuffle."""
    return triangles.sortWithinPartitions(*OUT)
