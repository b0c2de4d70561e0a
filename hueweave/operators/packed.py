"""Triangles of graphs whose cells are larger than memory as rows: refined cells, packed edges, a kernel that can count.

A vertex keeps its colour of 1..q and gets one of t shades by a second, independent colouring, t as small as cells of
CELL_EDGES edges allow.  A packed cell is an unordered triplet of shaded colours; every edge is sent to the q * t cells that
hold both its ends' shaded colours, as one of many in a compressed list.  A triangle has one packed cell, and the colours of
its vertices in ascending order give the cell of the q^3 that owns it.  Inside a packed cell the edges are numpy arrays, and what is
only counted is counted there: no path and, unless asked for, no triangle becomes a row.

Where vertices fall into parts without edges inside, shaded colours are numbered apart in each part, and packed cells have three
different parts: an edge needs fewer copies for cells of the same size.  Neighbouring cells in one task share lists.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, combinations_with_replacement, product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.colour import PURE
from ..sources.shared import kept

#: Edges of a packed cell at most, on average; edges packed into lists at once; tasks at most and, for many small cells, at least; copies of edges that make a task.
CELL_EDGES, BUFFER, MOST_TASKS, LEAST_TASKS, TASK_EDGES = 8_000_000, 2_000_000, 2048, 32, 16_000_000
#: Paths looked at together, and bytes of the table that marks ends of closing edges.
PATHS, MARKS = 1 << 20, 1 << 24
#: Rows of groups that a task sorts, on average at most, however few partitions the session has.
GROUP_ROWS = 500_000
#: Bytes of a batch of lists: JVM and worker hold one each, beside the lists that a task has read.
BATCH_BYTES = 4 << 20
SHADE_SEED = 1009
PACKED = "task int, pair int, n long, x0 long, y0 long, bx int, by int, body binary"
GIVES = {"rows": "machine int, v1 long, v2 long, v3 long", "cells": "machine int, n long", "vertices": "i long, n long", "total": "n long"}


def shades(m: int, q: int, most: int | None = None, parts: bool = False) -> int:
    """The smallest t with 6 m / (q t)^2 <= most: three colour pairs of 2 m / (q t)^2 edges meet in a packed cell; with parts, m / (q t)^2 in all."""
    return max(1, int(np.ceil(np.sqrt((1 if parts else 6) * m / (most or CELL_EDGES)) / q)))


def _planes(x: np.ndarray) -> bytes:
    """Numbers byte by byte, so that equal high bytes lie together."""
    return np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def _narrow(x: np.ndarray) -> np.ndarray:
    top = int(x.max(initial=0))
    return x.astype(np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)


def pack(x: np.ndarray, y: np.ndarray) -> tuple[int, int, int, int, int, bytes]:
    """(edges, first x, least y, bytes of an x step, bytes of a y, list) of edges sorted by x."""
    x0, y0 = int(x[0]), int(y.min())
    step, rest = _narrow(np.diff(x, prepend=x[:1])), _narrow(y - y0)
    return len(x), x0, y0, step.itemsize, rest.itemsize, pa.compress(_planes(step) + _planes(rest), codec="zstd", asbytes=True)


def unpack(n: int, x0: int, y0: int, bx: int, by: int, body: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw = np.frombuffer(pa.decompress(body, decompressed_size=n * (bx + by), codec="zstd", asbytes=True), np.uint8)
    read = lambda part, size: np.ascontiguousarray(part.reshape(size, n).T).view(f"u{size}").ravel().astype(np.int64)
    return np.cumsum(read(raw[: n * bx], bx)) + x0, read(raw[n * bx:], by) + y0


def _less(low: int, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids less by ``low``, in four bytes where they fit."""
    x, y = x - low, y - low
    fit = min(int(x[0]), int(y.min())) >= 0 and max(int(x[-1]), int(y.max())) < 1 << 31
    return (x.astype(np.int32), y.astype(np.int32)) if fit else (x, y)


def _ordered(pair: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct rows sorted by pair, x and y: as one number where that has room."""
    x0, y0 = int(x.min()), int(y.min())
    bx, by, bp = (int(v).bit_length() for v in (int(x.max()) - x0, int(y.max()) - y0, pair.max()))
    if bx + by + bp > 63:
        rows = [c[np.lexsort((y, x, pair))] for c in (pair, x, y)]
        new = np.any([c[1:] != c[:-1] for c in rows], axis=0)
        return tuple(c[np.concatenate([[True], new])] for c in rows)
    key = _distinct((((pair << bx) | (x - x0)) << by) | (y - y0))
    return key >> (bx + by), ((key >> by) & ((1 << bx) - 1)) + x0, (key & ((1 << by) - 1)) + y0


def _distinct(key: np.ndarray) -> np.ndarray:
    key = np.sort(key)
    return key[np.concatenate([[True], key[1:] != key[:-1]])] if len(key) else key


class _Plan:
    """Packed cells of s shaded colours, of each part if there are some, and the tasks that they are dealt to in order, so that neighbours share lists."""

    def __init__(self, s: int, tasks: int | None, parts: int = 0):
        self.s = s * max(1, parts)
        self.cells = [c for three in combinations(range(parts), 3) for c in product(*(range(k * s, k * s + s) for k in three))] if parts else list(combinations_with_replacement(range(s), 3))
        self.tasks = min(len(self.cells), tasks or MOST_TASKS)

    def of_task(self, task: int) -> list[tuple[int, int, int]]:
        n, k = len(self.cells), self.tasks
        return self.cells[-(-task * n // k): -(-(task + 1) * n // k)]

    def targets(self) -> dict[int, list[int]]:
        """Tasks that need the list of a pair of shaded colours."""
        out: dict[int, set[int]] = {}
        for task in range(self.tasks):
            for a, b, c in self.of_task(task):
                for lo, hi in ((a, b), (b, c), (a, c)):
                    out.setdefault(lo * self.s + hi, set()).add(task)
        return {k: sorted(v) for k, v in out.items()}


def _edges(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
    """Columns u, v, a, b of rows of edges."""
    for batch in batches:
        yield tuple(batch.column(c).to_numpy() for c in ("u", "v", "a", "b"))


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[list[np.ndarray]]:
    """Columns of rows sorted by their first, cut where its value changes."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        now = [c.to_numpy() for c in batch.columns]
        cut = int(np.searchsorted(now[0], now[0][-1]))
        if held and (cut or held[-1][0][-1] != now[0][0]):
            yield [np.concatenate(c) for c in zip(*held, [c[:cut] for c in now])]
            held = []
        elif cut:
            yield [c[:cut] for c in now]
        held.append([c[cut:] for c in now])
    if held:
        yield [np.concatenate(c) for c in zip(*held)]


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
    """Edges u, v, a, b between the items of a group, from rows (group, item, shaded colour) sorted by both; repeats of a row count once."""
    for g, i, k in _whole_groups(batches):
        new = np.ones(len(g), bool)
        new[1:] = (g[1:] != g[:-1]) | (i[1:] != i[:-1])
        g, i, k = g[new], i[new], k[new]
        left, step = np.arange(len(g)), 0
        while len(left):
            step += 1
            left = left[: np.searchsorted(left, len(g) - step)]
            left = left[g[left] == g[left + step]]
            yield i[left], i[left + step], k[left], k[left + step]


def _packer(s: int, targets: dict[int, list[int]], read=_edges):
    def flush(held: list[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
        u, v, a, b = (np.concatenate(c) for c in zip(*held))
        held.clear()
        swap = a > b
        pair, x, y = _ordered(np.minimum(a, b).astype(np.int64) * s + np.maximum(a, b), np.where(swap, v, u), np.where(swap, u, v))
        cuts = [0, *(np.flatnonzero(np.diff(pair)) + 1).tolist(), len(pair)]
        for i, j in zip(cuts, cuts[1:]):
            to, *fields = targets[int(pair[i])], *pack(x[i:j], y[i:j])
            yield pa.RecordBatch.from_arrays([pa.array(to, pa.int32()), *(pa.array([f] * len(to), t) for f, t in zip(
                (int(pair[i]), *fields), (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())))],
                names=["task", "pair", "n", "x0", "y0", "bx", "by", "body"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for some in read(batches):
            if len(some[0]):
                held.append(some)
                rows += len(some[0])
            if rows >= BUFFER:
                yield from flush(held)
                held, rows = [], 0
        if held:
            yield from flush(held)

    return run


def _codes(*parts: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Sorted distinct ids and the parts as positions among them, by a table where the ids are close together."""
    some = [p for p in parts if len(p)]
    low, high = min(int(p.min()) for p in some), max(int(p.max()) for p in some)
    if high - low < min(1 << 25, 64 * sum(len(p) for p in some)):
        seen = np.zeros(high - low + 1, bool)
        for p in some:
            seen[p - low] = True
        names = np.flatnonzero(seen)
        place = np.cumsum(seen, dtype=np.int32) - 1
        return names + low, [place[p - low] for p in parts]
    names = np.unique(np.concatenate(some))
    return names, [np.searchsorted(names, p).astype(np.int32) for p in parts]


class _Lists:
    """Edges (a, b), repeats dropped, as sorted lists of b for every a."""

    def __init__(self, a: np.ndarray, b: np.ndarray, na: int, nb: int):
        key = a.astype(np.int64)
        key *= nb
        key += b
        self.key, self.nb = _distinct(key), nb
        del key
        a, self.b = self.edges()
        self.begin = np.zeros(na + 1, np.int64)
        np.cumsum(np.bincount(a, minlength=na), out=self.begin[1:])
        self.size = np.diff(self.begin)

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        """(a, b) of the edges, sorted by both."""
        a = self.key // self.nb
        return a.astype(np.int32), (self.key - a * self.nb).astype(np.int32)


def _closing(mark: np.ndarray, walk: np.ndarray, marked: _Lists, walked: _Lists, nz: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """For edges sorted by ``mark``: (first edge, ends of its paths, z of the paths, whether z is in the marked list), in chunks."""
    if not len(mark):
        return
    ends = np.cumsum(walked.size[walk])
    rows = max(1, MARKS // nz)
    by_table = ends[-1] * rows > 2_000 * (int(mark[-1]) - int(mark[0]) + 1)  # else too few paths for a table's worth
    table = np.zeros(rows * nz, bool) if by_table else None
    start = 0
    while start < len(mark):
        before = int(ends[start - 1]) if start else 0
        end = int(np.searchsorted(ends, before + PATHS))
        if by_table:
            end = min(end, int(np.searchsorted(mark, mark[start] + rows)))
        end = max(start + 1, min(end, len(mark)))
        size, upto = walked.size[walk[start:end]], ends[start:end] - before
        z = walked.b[np.arange(upto[-1]) + np.repeat(walked.begin[walk[start:end]] - upto + size, size)]
        if by_table:
            first, last = int(mark[start]), int(mark[end - 1])
            at = marked.key[marked.begin[first]: marked.begin[last + 1]] - first * nz
            table[at] = True
            hit = table[np.repeat((mark[start:end].astype(np.int64) - first) * nz, size) + z]
            table[at] = False
        else:
            want = np.repeat(mark[start:end].astype(np.int64) * nz, size) + z
            place = np.searchsorted(marked.key, want)
            place[place == len(marked.key)] = 0
            hit = marked.key[place] == want
        yield start, upto, z, hit
        start = end


def _cell(cell: tuple[int, int, int], edges, t: int, q: int, give: str, low: int = 0) -> Iterator[list[np.ndarray]]:
    """What one packed cell gives: columns of GIVES[give].  Ids of the edges are less by ``low``."""
    a, b, c = cell
    (x, y), (y2, z2), (x3, z3) = edges(a, b), edges(b, c), edges(a, c)
    if not (len(x) and len(y2) and len(x3)):
        return
    # ends of one colour are numbered together
    if a == b == c:
        xn, (x, y, y2, z2, x3, z3) = _codes(x, y, y2, z2, x3, z3)
        yn = zn = xn
    elif a == b:
        xn, (x, y, y2, x3) = _codes(x, y, y2, x3)
        yn = xn
        zn, (z2, z3) = _codes(z2, z3)
    elif b == c:
        xn, (x, x3) = _codes(x, x3)
        yn, (y, y2, z2, z3) = _codes(y, y2, z2, z3)
        zn = yn
    else:
        xn, (x, x3) = _codes(x, x3)
        yn, (y, y2) = _codes(y, y2)
        zn, (z2, z3) = _codes(z2, z3)
    xn, yn, zn = (n.astype(np.int64) + low for n in (xn, yn, zn))
    nz = len(zn)
    second = _Lists(y2, z2, len(yn), nz)
    del y2, z2
    third = _Lists(x3, z3, len(xn), nz)
    del x3, z3
    first = _Lists(x, y, len(xn), len(yn))
    x, y = first.edges()
    del first
    ka, kb, kc = a // t % q, b // t % q, c // t % q
    # owners by the order of the ids, bits x < y, y < z, x < z
    owner = np.zeros(8, np.int64)
    for bits, k in ((7, (ka, kb, kc)), (5, (ka, kc, kb)), (3, (kb, ka, kc)), (2, (kb, kc, ka)), (4, (kc, ka, kb)), (0, (kc, kb, ka))):
        owner[bits] = (k[0] * q + k[1]) * q + k[2] + 1
    counts, total = [np.zeros(len(n), np.int64) for n in (xn, yn, zn)], np.zeros(8, np.int64)
    some = (second.size[y] > 0) & (third.size[x] > 0)
    short = second.size[y] <= third.size[x]
    for use, mark, walk, marked, walked in ((some & short, x, y, third, second), (some & ~short, y, x, second, third)):
        at = np.flatnonzero(use)
        at = at if mark is x else at[np.argsort(mark[at], kind="stable")]
        m, w = mark[at], walk[at]
        for start, upto, z, hit in _closing(m, w, marked, walked, nz):
            if give == "total" or give == "cells" and ka == kb == kc:
                total[7] += np.count_nonzero(hit)
                continue
            found = np.flatnonzero(hit)
            if not len(found):
                continue
            edge = start + np.searchsorted(upto, found, "right")
            if give == "vertices":
                per = np.bincount(edge - start, minlength=len(upto))
                i = at[start: start + len(upto)]
                counts[0] += np.bincount(x[i], per, len(xn)).astype(np.int64)
                counts[1] += np.bincount(y[i], per, len(yn)).astype(np.int64)
                counts[2] += np.bincount(z[found], minlength=nz)
                continue
            i = at[edge]
            vx, vy, vz = xn[x[i]], yn[y[i]], zn[z[found]]
            bits = (vx < vy) * 4 + (vy < vz) * 2 + (vx < vz)
            if give == "cells":
                total += np.bincount(bits, minlength=8)
                continue
            low, high = np.minimum(np.minimum(vx, vy), vz), np.maximum(np.maximum(vx, vy), vz)
            yield [owner[bits].astype(np.int32), low, vx + vy + vz - low - high, high]
    if give == "cells":
        yield [owner.astype(np.int32), total]
    elif give == "total":
        yield [total[7:]]
    elif give == "vertices":
        for names, n in zip((xn, yn, zn), counts):
            yield [names[n > 0], n[n > 0]]


def _runner(plan: _Plan, t: int, q: int, give: str):
    names = [f.split()[0] for f in GIVES[give].split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lists: dict[int, dict[int, list[tuple]]] = {}
        for batch in batches:
            bodies = batch.column("body")  # lists stay where they came in
            for k, (task, pair, *packed) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("task", "pair", "n", "x0", "y0", "bx", "by")))):
                lists.setdefault(task, {}).setdefault(pair, []).append((*packed, bodies[k].as_buffer()))
        for task, own in lists.items():
            keep, read = sum(p[0] for v in own.values() for p in v) <= CELL_EDGES, {}
            low = max(0, min(min(p[1:3]) for v in own.values() for p in v))

            def edges(lo: int, hi: int):
                pair = lo * plan.s + hi
                if pair in read:
                    return read[pair]
                parts = [_less(low, *unpack(*p)) for p in own.get(pair, ())]
                got = tuple(np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, np.int64) for k in (0, 1))
                if keep:
                    read[pair] = got
                return got

            for cell in plan.of_task(task):
                for columns in _cell(cell, edges, t, q, give, low):
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=names)

    return run


def found(e: DataFrame, q: int, seed: int = 7, colouring: str = "hash", give: str = "rows", most: int | None = None, tasks: int | None = None,
          parts: tuple[int, int] | None = None) -> DataFrame:
    """Of edges (u, v), u < v, repeated or not, which are written once: 'rows' (machine, v1, v2, v3), every triangle once with the cell of
    the q^3 that owns it; 'cells' (machine, n) or 'vertices' (i, n), triangles of cells that have any, or of vertices; 'total' (n), parts of all.

    ``most`` bounds the edges of a packed cell; ``tasks`` the tasks, which otherwise have about TASK_EDGES
    copies of edges.  ``parts`` (d, n) says that a vertex lies in part "id modulo d" of n, and that no part has edges inside."""
    half = kept(e, "edges")
    plan, t, shaded = _planned(half.count(), q, seed, colouring, most, tasks, parts)
    lists = half.select("u", "v", shaded("u").alias("a"), shaded("v").alias("b")).mapInArrow(_packer(plan.s, plan.targets()), PACKED)
    return _given(lists, plan, t, q, give)


def found_in_groups(rows: DataFrame, group: str, item: str, q: int, seed: int = 7, colouring: str = "hash", give: str = "rows", most: int | None = None,
                    tasks: int | None = None) -> DataFrame:
    """``found`` for the graph that links all items of a group, from rows of groups and items, both integers, repeated or not.

    No edge becomes a row: a row carries its item's shaded colour, and pairs are made where they are packed.  Cells follow
    from the groups' pairs of rows, so repeats make them smaller.  A group lies in one task, which goes through its pairs step by step."""
    held = rows.select(F.col(group).cast("long").alias("g"), F.col(item).cast("long").alias("i")).where("g IS NOT NULL AND i IS NOT NULL")
    sizes = held.groupBy("g").agg(F.count(F.lit(1)).alias("n")).agg(F.sum(F.expr("n * (n - 1) div 2")), F.sum("n")).first()
    m, n = sizes[0] or 0, -(-(sizes[1] or 0) // GROUP_ROWS)
    to = ("g",) if n <= int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")) else (n, "g")
    plan, t, shaded = _planned(m, q, seed, colouring, most, tasks, None)
    lists = held.repartition(*to).withColumn("k", shaded("i")).sortWithinPartitions("g", "i").mapInArrow(_packer(plan.s, plan.targets(), _pairs), PACKED)
    return _given(lists, plan, t, q, give)


def _planned(m: int, q: int, seed: int, colouring: str, most: int | None, tasks: int | None, parts: tuple[int, int] | None):
    """Packed cells for m edges, shades of a colour, and the shaded colour of a column of vertices."""
    t = shades(m, q, most, bool(parts))
    every, n = parts or (1, 0)
    plan = _Plan(q * t, tasks or min(MOST_TASKS, max(LEAST_TASKS, -(-m * q * t // TASK_EDGES))), n)

    def shaded(c: str) -> Column:
        return (F.pmod(F.col(c), F.lit(every)) * (q * t) + (PURE[colouring](F.col(c), q, seed) - 1) * t + PURE["hash"](F.col(c), t, SHADE_SEED) - 1).cast("int")

    return plan, t, shaded


def bound_batches(spark: SparkSession) -> None:
    """Lists reach a worker in batches of at most BATCH_BYTES: a runtime setting of the session, left so as frames run later."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    had = str(spark.conf.get(key, None) or "")
    if not had.isdigit() or not 0 < int(had) <= BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))


def _given(lists: DataFrame, plan: _Plan, t: int, q: int, give: str) -> DataFrame:
    bound_batches(lists.sparkSession)
    out = lists.repartitionById(plan.tasks, "task").mapInArrow(_runner(plan, t, q, give), GIVES[give])
    if give in ("rows", "total"):
        return out.where("n > 0") if give == "total" else out
    key = out.columns[0]
    return out.groupBy(key).agg(F.sum("n").alias("n")).where("n > 0")
