"""Graphs of items that share groups, worked on by classes of items with the same shared groups; no pair becomes a row.

Items of a class are twins: they have each other and the same neighbours.  A class is known by its smallest item and its neighbours
are the items of its groups.  Classes lie in blocks, those with the same largest group together.  A block's task reads what its
classes' groups hold, as packed lists.  Degrees take a task for every block, triangles one for every pair of blocks: a class is a
row of bits over the items that both blocks reach, in ascending order, and one AND gives the common neighbours of all
items of two classes; counts of bits up to each item give what lies between and behind them.

Cliques of four take a task for every block again.  It reads its classes and their neighbours as classes with their groups and members.
The neighbours of a class that have the same neighbours among them are one again, so few rows are left of thousands;
triangles among these, weighted by the members behind an item of the class, are the cliques that the item begins.  Triangles are
listed in the same way, from each smallest vertex: the list is all that grows with pairs.

A class of a hot group, one of very many classes, doesn't look through them.  Its neighbours by hot groups count by kinds, classes with the
same hot groups, and by shapes, the kinds' hot groups that the class has too: neighbours whose shapes meet are adjacent.  Only adjacent
neighbours whose shapes don't meet, crossings, are looked at as rows.  A clique's three later items have none, one, two or three crossings.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations_with_replacement

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import kept

#: Classes of a block, on average, until there are MOST_BLOCKS of them; rows packed at once; words of bits looked at together; items of a group that is kept as bits.
ROWS, MOST_BLOCKS, BUFFER, WORDS, LONG = 1024, 64, 2_000_000, 1 << 17, 256
#: Pairs of items looked at together.
PAIRS = 1 << 17
#: Classes of a block of cliques, on average; cells of matrices looked at together.
CLIQUE_ROWS, CELLS = 256, 1 << 20
#: Classes of a hot group, at least; from the square of it on, the root of a block's classes.
HOT = 64
#: Tasks that list the triangles of a block, each of some of its items.
SHARES = 4
DEGREES, TRIANGLES, CLIQUES, ROW = "i long, lower long, upper long, mix long", "i long, n long, s2 long, s3 long", "m1 long, cliques long", "v1 long, v2 long, v3 long"


# --- classes and blocks --------------------------------------------------------------------------

def _placed(rows: DataFrame, group: str, item: str, most_rows: int) -> tuple[DataFrame, int]:
    """(line, i, cls, block): every shared group's items with their class and its block, 0.. below the second result."""
    d = rows.select(F.col(group).alias("g"), F.col(item).cast("long").alias("i")).where("g IS NOT NULL AND i IS NOT NULL").distinct()
    shared = kept(d.groupBy("g").agg(F.count(F.lit(1)).alias("n")).where("n > 1").withColumn("line", F.monotonically_increasing_id()), "shared")
    inc = kept(d.join(shared, "g").select("line", "n", "i"), "incidence")
    sets = inc.groupBy("i").agg(F.sort_array(F.collect_list("line")).alias("lines"), F.max(F.struct("n", "line")).alias("top"))
    least = sets.groupBy("lines").agg(F.min("i").alias("cls"))
    members = kept(sets.join(least, "lines").select("i", "cls", F.col("top.line").alias("lead")), "members")
    leads = members.where("i = cls").groupBy("lead").agg(F.count(F.lit(1)).alias("k"))
    total = leads.agg(F.coalesce(F.sum("k"), F.lit(0))).first()[0]
    size = max(most_rows, -(-total // MOST_BLOCKS))
    large, base, own = leads.where(F.col("k") >= size).collect(), 0, []  # at most MOST_BLOCKS rows
    for r in sorted(large, key=lambda r: r["lead"]):
        parts = -(-r["k"] // size)
        own.append((r["lead"], base, parts))
        base += parts
    rest = max(1, -(-(total - sum(r["k"] for r in large)) // size))
    places = rows.sparkSession.createDataFrame(own, "lead long, base int, parts int")
    block = F.when(F.col("base").isNull(), F.lit(base) + F.pmod(F.xxhash64("lead"), F.lit(rest))).otherwise(F.col("base") + F.pmod(F.xxhash64("cls"), F.col("parts")))
    placed = members.join(F.broadcast(places), "lead", "left").select("i", "cls", block.cast("int").alias("block"))
    return inc.select("line", "i").join(placed, "i"), base + rest


def _needed(tagged: DataFrame) -> DataFrame:
    """The rows of ``_placed`` for each block b whose classes have the group."""
    needs = tagged.groupBy("line").agg(F.collect_set("block").alias("bs"))
    return tagged.join(needs, "line").select(F.explode("bs").alias("b"), "line", "i", "cls", "block")


def _blocks(rows: DataFrame, group: str, item: str, most_rows: int) -> tuple[DataFrame, int]:
    """(b, line, i, cls): for each of the blocks 0.. what the groups of its classes hold; cls is null where the item isn't the block's own."""
    tagged, blocks = _placed(rows, group, item, most_rows)
    return _needed(tagged).select("b", "line", "i", F.when(F.col("b") == F.col("block"), F.col("cls")).alias("cls")), blocks


def _near_blocks(rows: DataFrame, group: str, item: str, most_rows: int) -> tuple[DataFrame, int]:
    """(b, line, i, cls): for each of the blocks 0.. its classes and their neighbours.  A row is a class i with a group, and cls is null where the
    class isn't the block's own; or, with line -1, an item i of the class cls."""
    tagged, blocks = _placed(rows, group, item, most_rows)
    tagged = kept(tagged, "tagged")
    heads = tagged.where("i = cls")
    near = kept(_needed(heads).select("b", "cls").distinct(), "near")
    groups = near.join(heads, "cls").select("b", "line", "i", F.when(F.col("b") == F.col("block"), F.col("cls")).alias("cls"))
    items = near.join(tagged.select("i", "cls").distinct(), "cls").select("b", F.lit(-1).cast("long").alias("line"), "i", "cls")
    return groups.unionByName(items), blocks


def _planes(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def _packer(targets: list[list[int]]):
    """Rows of ``_blocks`` as compressed lists, a list once to each task of its block."""

    def flush(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held)
        b, line, i = (t.column(c).to_numpy() for c in ("b", "line", "i"))
        own = t.column("cls").is_valid().to_numpy()
        cls = np.where(own, t.column("cls").fill_null(0).to_numpy(), 0)
        order = np.lexsort((i, line, b))
        b, line, i, own, cls = (x[order] for x in (b, line, i, own, cls))
        cuts = [0, *(np.flatnonzero(np.diff(b)) + 1).tolist(), len(b)]
        for s, e in zip(cuts, cuts[1:]):
            body = b"".join(_planes(x) for x in (np.diff(line[s:e], prepend=0), np.diff(i[s:e], prepend=0), cls[s:e], own[s:e].view(np.uint8)))
            to, packed = targets[int(b[s])], pa.compress(body, codec="zstd", asbytes=True)
            yield pa.RecordBatch.from_arrays([pa.array(to, pa.int32()), pa.array([int(b[s])] * len(to), pa.int32()), pa.array([e - s] * len(to), pa.int64()),
                                              pa.array([packed] * len(to), pa.binary())], names=["task", "b", "n", "body"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                rows += batch.num_rows
            if rows >= BUFFER:
                yield from flush(held)
                held, rows = [], 0
        if held:
            yield from flush(held)

    return run


def _unpack(n: int, body: bytes) -> tuple[np.ndarray, ...]:
    raw = np.frombuffer(pa.decompress(body, decompressed_size=25 * n, codec="zstd", asbytes=True), np.uint8)
    read = lambda k: np.ascontiguousarray(raw[8 * n * k: 8 * n * (k + 1)].reshape(8, n).T).view(np.int64).ravel()
    return np.cumsum(read(0)), np.cumsum(read(1)), read(2), raw[24 * n:].astype(bool)


class _Block:
    """Groups as ascending items, classes with their groups and items; classes with the same largest groups lie together."""

    def __init__(self, parts: list[tuple[int, bytes]]):
        line, item, cls, own = (np.concatenate(x) for x in zip(*(_unpack(*p) for p in parts)))
        order = np.lexsort((item, line))
        line, self.item, cls, own = (x[order] for x in (line, item, cls, own))
        self.begin = np.concatenate([[0], np.flatnonzero(np.diff(line)) + 1, [len(line)]]).astype(np.int64)
        size = np.diff(self.begin)
        code = np.repeat(np.arange(len(size)), size)
        head = np.flatnonzero(own & (cls == self.item))  # the class's smallest item has a row for each of its groups
        by = head[np.lexsort((code[head], -size[code[head]], cls[head]))]
        cut = np.flatnonzero(np.diff(cls[by], prepend=cls[by][:1] - 1))
        groups = np.split(code[by], cut[1:])
        order = sorted(range(len(groups)), key=lambda k: groups[k].tolist())
        self.groups = [groups[k] for k in order]
        names = cls[by][cut]
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        mine = np.unique(np.stack([place[np.searchsorted(names, cls[own])], self.item[own]]), axis=1)
        self.member = mine[1]
        self.first = np.searchsorted(mine[0], np.arange(len(order) + 1))

    def bits(self, universe: np.ndarray) -> np.ndarray:
        """Rows of the classes over the items of ``universe``, 64 a word, padded to eight words."""
        place = np.searchsorted(universe, self.item)
        place[place == len(universe)] = 0
        held = universe[place] == self.item
        words = -(-len(universe) // 512) * 8
        out, long = np.zeros((len(self.groups), words), np.uint64), {}
        rows, at = [], []
        for k, groups in enumerate(self.groups):
            for g in groups.tolist():
                s, e = self.begin[g], self.begin[g + 1]
                if e - s < LONG:
                    p = place[s:e][held[s:e]]
                    rows.append(np.full(len(p), k))
                    at.append(p)
                    continue
                if g not in long:
                    row = np.zeros(words * 64, bool)
                    row[place[s:e][held[s:e]]] = True
                    long[g] = np.packbits(row, bitorder="little").view(np.uint64)
                out[k] |= long[g]
        if rows:
            rows, at = np.concatenate(rows), np.concatenate(at)
            np.bitwise_or.at(out, (rows, at >> 6), np.uint64(1) << (at & 63).astype(np.uint64))
        return out


class _Near:
    """Classes 0.. with their items and groups, and groups with their classes; ``own`` are the block's."""

    def __init__(self, parts: list[tuple[int, bytes]]):
        line, i, cls, own = (np.concatenate(x) for x in zip(*(_unpack(*p) for p in parts)))
        items = line < 0
        order = np.lexsort((i[items], cls[items]))
        self.member, of = i[items][order], cls[items][order]
        names, first = np.unique(of, return_index=True)
        self.first = np.append(first, len(of))
        code, line, own = np.searchsorted(names, i[~items]), line[~items], own[~items]
        self.own = np.unique(code[own])
        _, line, size = np.unique(line, return_inverse=True, return_counts=True)
        use = size[line] > 1  # other groups link nothing
        code, line = code[use], line[use]
        order = np.lexsort((line, code))
        self.line, self.at = line[order], np.searchsorted(code[order], np.arange(len(names) + 1))
        order = np.lexsort((code, line))
        self.code, self.begin = code[order], np.searchsorted(line[order], np.arange(len(size) + 1))

    def around(self, c: int) -> np.ndarray:
        """A class and its neighbours."""
        lines = self.line[self.at[c]: self.at[c + 1]]
        return np.unique(np.concatenate([[c], *(self.code[self.begin[g]: self.begin[g + 1]] for g in lines.tolist())]))

    def reduced(self, near: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row of each class of ``near``, which rows are adjacent, each to itself): classes with the same neighbours in ``near`` share a row.
        There are two classes at least, and each has a group with another."""
        row, flat = _spans(self.at, near)
        _, line, size = np.unique(self.line[flat], return_inverse=True, return_counts=True)
        use = size[line] > 1
        row = row[use]
        some, line = np.unique(line[use], return_inverse=True)
        bits = np.zeros((len(some), -(-len(near) // 64)), np.uint64)
        np.bitwise_or.at(bits, (line, row >> 6), np.uint64(1) << (row & 63).astype(np.uint64))
        rows = np.bitwise_or.reduceat(bits[line], np.searchsorted(row, np.arange(len(near))), axis=0)
        _, first, of = np.unique(rows.view(f"V{rows.shape[1] * 8}").ravel(), return_index=True, return_inverse=True)
        return of, np.unpackbits(rows[first].view(np.uint8), axis=1, bitorder="little")[:, first].astype(float)


class _Kinds:
    """Hot groups of a block: classes by kinds, and what the classes of a kind have in common."""

    def __init__(self, block: _Near):
        size, n = np.diff(block.begin), len(block.at) - 1
        names = np.flatnonzero(size >= max(HOT, int(n ** 0.5)))
        hot = np.zeros(len(size), bool)
        hot[names] = True
        place, of = np.cumsum(hot) - 1, np.repeat(np.arange(n), np.diff(block.at))
        use = hot[block.line]
        bits = np.zeros((n, max(1, -(-len(names) // 8))), np.uint8)
        np.bitwise_or.at(bits, (of[use], place[block.line[use]] >> 3), np.uint8(1) << (place[block.line[use]] & 7).astype(np.uint8))
        self.bits, self.kind = np.unique(bits, axis=0, return_inverse=True)
        self.kind = self.kind.ravel()
        self.has = np.unpackbits(self.bits, axis=1, bitorder="little").astype(np.float32)
        self.block, self.line = block, block.line[~use]  # a class's other groups
        self.at = np.concatenate([[0], np.cumsum(~use)])[block.at]
        row, flat = _spans(block.first, np.arange(n))
        self.item = np.unique(block.member)
        rank, kind = np.searchsorted(self.item, block.member[flat]), self.kind[row]
        order = np.lexsort((rank, kind))
        self.key = kind[order] * len(self.item) + rank[order]  # items by kind
        self.end = np.searchsorted(kind[order], np.arange(len(self.bits)), "right")
        line, code = np.repeat(np.arange(len(size)), size), block.code
        line, code = line[~hot[line]], code[~hot[line]]
        cut = np.flatnonzero(np.diff(line, prepend=-1))
        apart = ~np.bitwise_and.reduceat(bits[code], cut, axis=0).any(axis=1) if len(cut) else np.zeros(0, bool)
        mixed = np.repeat(apart, np.diff(np.append(cut, len(line))))  # other groups whose classes have no hot group in common
        self.mixed, self.mixed_code, self.class_bits = line[mixed], code[mixed], bits
        self.now = -1

    def behind(self, kinds: np.ndarray, items: np.ndarray) -> np.ndarray:
        """Items of kinds behind each of some."""
        rank = np.searchsorted(self.item, items)
        return self.end[kinds] - np.searchsorted(self.key, kinds * len(self.item) + rank[:, None], "right")

    def turn(self, kind: int) -> None:
        """What the classes of a kind share: their neighbours by hot groups."""
        if kind == self.now:
            return
        self.now, mine = kind, self.bits[kind]
        self.near = np.flatnonzero((self.bits & mine).any(axis=1))
        shapes, self.shape = np.unique(self.bits[self.near] & mine, axis=0, return_inverse=True)
        self.shape = self.shape.ravel()
        self.meet = np.zeros((len(shapes) + 1,) * 2)  # the last one, of no hot group of the kind, meets none
        self.meet[:-1, :-1] = (shapes[:, None] & shapes[None]).any(axis=2)
        self.place = np.full(len(self.bits), -1)
        self.place[self.near] = np.arange(len(self.near))
        self.split = np.zeros(0, np.int64)
        if len(shapes) > 1:
            inside = self.place[self.kind[self.mixed_code]] >= 0
            line, code = self.mixed[inside], self.mixed_code[inside]
            cut = np.flatnonzero(np.diff(line, prepend=-1))
            if len(cut):
                apart = ~np.bitwise_and.reduceat(self.class_bits[code], cut, axis=0).any(axis=1)
                self.split = np.unique(code[np.repeat(apart, np.diff(np.append(cut, len(line))))])
            self.cross = (self.has[self.near] @ self.has[self.near].T > 0) & (self.meet[self.shape][:, self.shape] == 0)
            m = self.meet[:-1, :-1] == 0
            self.three = bool((((m.astype(float) @ m) > 0) & m).any())  # three shapes of which no two meet
        else:
            self.cross, self.three = np.zeros((len(self.near),) * 2, bool), False
        self.crossed = self.cross.any(axis=1)
        self.inner = _Crossings(self, np.flatnonzero(self.crossed), self.split)

    def others(self, classes: np.ndarray) -> np.ndarray:
        """Classes that share an other group with some, and these."""
        lines = np.unique(self.line[_spans(self.at, classes)[1]])
        return np.unique(np.concatenate([classes, self.block.code[_spans(self.block.begin, lines)[1]]]))

    def outer(self, c: int) -> _Crossings | None:
        """Crossings of a class's neighbours without a hot group of its kind."""
        more = self.others(np.array([c]))
        more = more[self.place[self.kind[more]] < 0]
        if not len(more):
            return None
        reached = self.others(more)
        kinds = self.has[self.near] @ self.has[self.kind[more]].any(axis=0).astype(np.float32) > 0
        split = self.split[kinds[self.place[self.kind[self.split]]]]
        return _Crossings(self, np.flatnonzero(kinds), np.unique(np.concatenate([more, split, reached[self.place[self.kind[reached]] >= 0]])))

    def cliques(self, c: int, mine: np.ndarray) -> np.ndarray:
        """Triangles behind each of a class's items among its neighbours."""
        self.turn(self.kind[c])
        outer, shapes = self.outer(c), len(self.meet) - 1
        of_kind = np.zeros((len(self.near), shapes))
        of_kind[np.arange(len(self.near)), self.shape] = 1
        most = max(len(x.shape) for x in (self.inner, outer) if x)
        out, step = np.zeros(len(mine), np.int64), max(1, CELLS // max(len(self.near), most * len(self.meet), len(self.meet) ** 2))
        for s in range(0, len(mine), step):
            v = mine[s: s + step]
            near = self.behind(self.near, v)
            whole = near @ of_kind
            total = weighted_triangles(self.meet[:-1, :-1], whole)
            if len(self.inner.shape):
                w, deg = self.inner.weights(near, v)
                both = (self.meet[:-1, :-1] * whole[:, None, :]) @ self.meet[:-1, :-1]  # items whose shapes meet two shapes
                one = (deg * both[:, self.inner.shape]).sum(axis=2).astype(np.int64)
                total = total + ((one + self.forks(deg)) * w.astype(np.int64)).sum(axis=1) // 2 + self.inner.triangles(w)
            if outer:
                w, deg = outer.weights(near, v)
                loops = outer.shape == shapes
                total = total + (self.forks(deg[:, loops]) * w[:, loops].astype(np.int64)).sum(axis=1) // 2 + outer.triangles(w)
                if self.three:
                    total = total - outer.triangles(w, outer.shape < shapes)
            out[s: s + step] = total
        return out

    def forks(self, deg: np.ndarray) -> np.ndarray:
        """Twice the pairs of an item's crossings whose other ends' shapes meet."""
        return (((deg @ self.meet[:-1, :-1]) * deg).sum(axis=2) - deg.sum(axis=2)).astype(np.int64)


class _Crossings:
    """Crossings among kinds of ``near`` and single classes, which the kinds leave out then; what has the same shape and crossings is one sum."""

    def __init__(self, of: _Kinds, kinds: np.ndarray, single: np.ndarray):
        self.of, self.kinds, self.single = of, kinds, single
        at, k, none = of.place[of.kind[single]], len(kinds), len(of.meet) - 1
        shape = np.concatenate([of.shape[kinds], np.where(at < 0, none, of.shape[at])])
        cross = np.zeros((len(shape),) * 2, bool)
        cross[:k, :k] = of.cross[np.ix_(kinds, kinds)]
        if len(single):
            has = of.has[of.kind[single]]
            cross[k:, :k] = has @ of.has[of.near[kinds]].T > 0
            row, flat = _spans(of.at, single)
            _, line, size = np.unique(of.line[flat], return_inverse=True, return_counts=True)
            use = size[line] > 1
            _, line = np.unique(line[use], return_inverse=True)
            share = np.zeros((len(single), line.max(initial=0) + 1), np.float32)
            share[row[use], line] = 1
            cross[k:, k:] = (has @ has.T > 0) | (share @ share.T > 0)
            cross[:k, k:] = cross[k:, :k].T
            cross &= of.meet[shape][:, shape] == 0
            loops = np.flatnonzero(shape == none)
            cross[loops, loops] = True  # twins are adjacent
        first, self.to = np.zeros(0, np.int64), np.full(len(shape), -1)
        if len(shape):
            bits = np.concatenate([np.packbits(cross, axis=1), shape[:, None].astype(">i4").view(np.uint8)], axis=1)
            _, first, same = np.unique(bits.view(f"V{bits.shape[1]}").ravel(), return_index=True, return_inverse=True)
            some = cross[first].any(axis=1)
            self.to = np.where(some, np.cumsum(some) - 1, -1)[same]
            first = first[some]
        self.shape, self.cross = shape[first], cross[np.ix_(first, first)].astype(np.float32)
        ends = np.flatnonzero(self.shape == none) if not of.three else np.arange(len(first))
        closed = (self.cross[ends] @ self.cross > 0) & (self.cross[ends] > 0)
        tri = closed.any(axis=0)
        tri[ends[closed.any(axis=1)]] = True
        self.tri, self.cross = np.flatnonzero(tri), self.cross.astype(float)
        self.place, flat = _spans(of.block.first, single)
        self.item, self.home = of.block.member[flat], at
        self.form = np.zeros((len(first), none + 1))
        self.form[np.arange(len(first)), self.shape] = 1
        self.summed = np.zeros((len(shape), len(first)))
        used = np.flatnonzero(self.to >= 0)
        self.summed[used, self.to[used]] = 1

    def weights(self, near: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(items of each sum behind each of ``v``, an item's crossings by shapes of their other ends), from the items of the kinds of ``near`` behind."""
        before = np.searchsorted(v, self.item)
        held = np.bincount(self.place * (len(v) + 1) + before, minlength=len(self.single) * (len(v) + 1)).reshape(-1, len(v) + 1)
        alone = held[:, ::-1].cumsum(axis=1)[:, ::-1][:, 1:]
        rest = near.T.copy()
        np.subtract.at(rest, self.home[self.home >= 0], alone[self.home >= 0])
        w = np.concatenate([rest[self.kinds], alone]).T @ self.summed
        return w, self.cross @ (w[:, :, None] * self.form[:, :-1])

    def triangles(self, w: np.ndarray, some: np.ndarray | None = None) -> np.ndarray:
        """Triples that are crossings of one another; only of some sums if they are given."""
        tri = self.tri if some is None else self.tri[some[self.tri]]
        return weighted_triangles(self.cross[np.ix_(tri, tri)], w[:, tri]) if len(tri) else np.zeros(len(w), np.int64)


def _spans(begin: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place in ``which``, position) of all positions of some spans."""
    size = begin[which + 1] - begin[which]
    place = np.repeat(np.arange(len(which)), size)
    return place, np.arange(len(place)) + np.repeat(begin[which] - np.cumsum(size) + size, size)


# --- kernels -------------------------------------------------------------------------------------

def _degrees(block: _Block, mod: int) -> Iterator[list[np.ndarray]]:
    """(i, lower, upper, mix) of a block's items: smaller and larger neighbours, and the sum over the larger of i * neighbour % mod."""
    for k, groups in enumerate(block.groups):
        near = np.unique(np.concatenate([block.item[block.begin[g]: block.begin[g + 1]] for g in groups]))
        own = block.member[block.first[k]: block.first[k + 1]]
        at = np.searchsorted(near, own)
        mix = np.zeros(len(own), np.int64)
        if mod:
            left = near % mod
            for n, (u, p) in enumerate(zip(own.tolist(), at.tolist())):
                mix[n] = (left[p + 1:] * (u % mod) % mod).sum()
        yield [own, at, len(near) - 1 - at, mix]


_LOW, _ONES = np.uint64(0x00FF00FF00FF00FF), np.uint64(0x0001000100010001)


def _of_eight(x: np.ndarray) -> np.ndarray:
    """Sums of the eight bytes of each word."""
    return ((((x & _LOW) + ((x >> np.uint64(8)) & _LOW)) * _ONES) >> np.uint64(48)).astype(np.int64)


class _Common:
    """Common neighbours of a class and others as rows of bits, counted up to any position."""

    def __init__(self, rows: np.ndarray):
        self.rows = rows
        self.per_word = np.bitwise_count(rows).view(np.uint64)
        self.upto = np.zeros((len(rows), self.per_word.shape[1] + 1), np.int64)
        np.cumsum(_of_eight(self.per_word), axis=1, out=self.upto[:, 1:])
        self.total = self.upto[:, -1]

    def at(self, row: np.ndarray, word: np.ndarray, bit: np.ndarray) -> np.ndarray:
        """Bits of a row up to and with a position."""
        eight = word >> 3
        before = self.per_word[row, eight] & ((np.uint64(1) << ((word & 7) * 8).astype(np.uint64)) - np.uint64(1))
        inside = self.rows[row, word] & (np.uint64(0xFFFFFFFFFFFFFFFF) >> (63 - bit).astype(np.uint64))
        return self.upto[row, eight] + _of_eight(before) + np.bitwise_count(inside)


def _pair(one: _Block, two: _Block) -> Iterator[list[np.ndarray]]:
    """(i, n, s2, s3): triangles i < v2 < v3 whose edge of i and v2 or v3 lies between the blocks: by its v2, n and the sum of v2; by its v3, the sum of v3."""
    universe = np.intersect1d(one.item, two.item)
    if not len(universe):
        return
    same = one is two
    left = one.bits(universe)
    right = left if same else two.bits(universe)
    sums = [np.zeros((3, len(one.member)), np.int64)]
    sums.append(sums[0] if same else np.zeros((3, len(two.member)), np.int64))
    spot = [np.minimum(np.searchsorted(universe, b.member), len(universe) - 1) for b in (one, two)]
    heads = spot[1][two.first[:-1]]
    known = universe[heads] == two.member[two.first[:-1]]
    head_word, head_bit = heads >> 6, (heads & 63).astype(np.uint64)
    for a in range(len(one.groups)):
        near = ((left[a][head_word] >> head_bit) & np.uint64(1)).astype(bool) & known
        if same:
            near[:a] = False
        others = np.flatnonzero(near)
        if not len(others):
            continue
        full = np.flatnonzero(left[a].reshape(-1, 8).any(axis=1))
        few = len(full) * 16 < left.shape[1]  # most words are empty: only the others are read
        words = (full[:, None] * 8 + np.arange(8)).ravel() if few else None
        row = left[a][words] if few else left[a]
        where = (lambda w, full=full: np.searchsorted(full, w >> 3) * 8 + (w & 7)) if few else (lambda w: w)
        mine = slice(one.first[a], one.first[a + 1])
        ids, at = one.member[mine], spot[0][mine]
        word, bit = where(at >> 6), at & 63
        step = max(1, WORDS // len(row))
        for s in range(0, len(others), step):
            part = others[s: s + step]
            common = _Common((right[part[:, None], words] if few else right[part]) & row)
            size = two.first[part + 1] - two.first[part]
            r = np.repeat(np.arange(len(part)), size)
            flat = np.arange(len(r)) + np.repeat(two.first[part] - np.cumsum(size) + size, size)
            other, p = two.member[flat], spot[1][flat]
            upto = common.at(r, where(p >> 6), p & 63)
            above = common.total[r] - upto
            wide = max(1, PAIRS // len(r))
            for c in range(0, len(ids), wide):
                v, w, b = ids[c: c + wide, None], word[c: c + wide, None], bit[c: c + wide, None]
                mine_upto = common.at(np.arange(len(part))[None, :], w, b)[:, r]
                later = other > v
                here = sums[0][:, mine.start + c: mine.start + c + len(v)]
                here[0] += (later * above).sum(axis=1)
                here[1] += (later * (above * other)).sum(axis=1)
                here[2] += (later * ((upto - 1 - mine_upto) * other)).sum(axis=1)
                foreign = (part > a)[r] if same else np.ones(len(r), bool)
                if foreign.any():
                    earlier = (other < v) & foreign
                    rest = earlier * (common.total[r] - mine_upto)
                    sums[1][0, flat] += rest.sum(axis=0)
                    sums[1][1, flat] += (rest * v).sum(axis=0)
                    sums[1][2, flat] += (earlier * ((mine_upto - 1 - upto) * v)).sum(axis=0)
    for block, got in ((one, sums[0]), *(() if same else ((two, sums[1]),))):
        some = np.flatnonzero(got.any(axis=0))
        if len(some):
            yield [block.member[some], *(x[some] for x in got)]


def weighted_triangles(near: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Triangles among items in rows, for each line of ``weight``, items of a row: ``near`` has 1 for rows that are adjacent, and for a row whose items are."""
    out, step = np.zeros(len(weight), np.int64), max(1, CELLS // near.size)
    self_near = np.diag(near).astype(np.int64)
    for s in range(0, len(weight), step):
        w = weight[s: s + step].astype(float)
        paths = near @ (w[:, :, None] * near)
        closed = ((paths * near) @ w[:, :, None])[:, :, 0].astype(np.int64)  # below 2^53, as no item counts more than the square of all
        whole = w.astype(np.int64)
        alone = whole * self_near
        triples, twos = (closed * whole).sum(axis=1), ((w @ near).astype(np.int64) * alone).sum(axis=1)
        out[s: s + step] = (triples - 3 * twos + 2 * alone.sum(axis=1)) // 6  # of distinct items, in any order
    return out


def _cliques(block: _Near) -> Iterator[list[np.ndarray]]:
    """(m1, cliques): of the block's items, cliques of four that they begin."""
    kinds = _Kinds(block)
    for c in block.own[np.argsort(kinds.kind[block.own], kind="stable")].tolist():
        mine = block.member[block.first[c]: block.first[c + 1]]
        if kinds.bits[kinds.kind[c]].any():
            n = kinds.cliques(c, mine)
            if n.any():
                yield [mine[n > 0], n[n > 0]]
            continue
        near = block.around(c)
        of, rows = block.reduced(near) if len(near) > 1 else (np.zeros(1, np.int64), np.ones((1, 1)))
        place, flat = _spans(block.first, near)
        behind = np.searchsorted(mine, block.member[flat])  # an item lies behind so many of the class
        held = np.bincount(of[place] * (len(mine) + 1) + behind, minlength=len(rows) * (len(mine) + 1)).reshape(len(rows), -1)
        weight = held[:, ::-1].cumsum(axis=1)[:, ::-1][:, 1:].T
        n = weighted_triangles(rows, weight)
        if n.any():
            yield [mine[n > 0], n[n > 0]]


def _listed(block: _Near, share: int) -> Iterator[list[np.ndarray]]:
    """(v1, v2, v3): triangles that a share of the block's items begins.  A class meets its own list of neighbours with each of theirs, once for
    neighbours with the same ones among its own; items of both lists behind a second vertex are its third ones."""
    held, rest = [], 0
    for c in block.own.tolist():
        mine = block.member[block.first[c]: block.first[c + 1]][share::SHARES]
        near = block.around(c)
        of, rows = block.reduced(near) if len(near) > 1 else (np.zeros(1, np.int64), np.ones((1, 1)))
        place, flat = _spans(block.first, near)
        order = np.argsort(block.member[flat])
        items, row = block.member[flat][order], of[place][order]
        for r in range(len(rows)) if len(mine) else ():
            second, both = items[row == r], items[rows[r][row] > 0]
            behind = np.searchsorted(both, second, "right")
            size = len(both) - behind
            ends = np.append(0, np.cumsum(size))
            for v, s in zip(mine.tolist(), np.searchsorted(second, mine, "right").tolist()):
                while ends[-1] > ends[s]:
                    e = max(s + 1, int(np.searchsorted(ends, ends[s] + CELLS, "right")) - 1)
                    n = int(ends[e] - ends[s])
                    at = np.arange(n) + np.repeat(behind[s:e] - (ends[s:e] - ends[s]), size[s:e])
                    held.append((np.full(n, v), np.repeat(second[s:e], size[s:e]), both[at]))
                    rest += n
                    if rest >= PAIRS:
                        yield [np.concatenate(x) for x in zip(*held)]
                        held, rest = [], 0
                    s = e
    if rest:
        yield [np.concatenate(x) for x in zip(*held)]


def _runner(pairs: list[tuple[int, ...]], give, names: list[str], make=_Block, shares: int = 1):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, dict[int, list[tuple[int, bytes]]]] = {}
        for batch in batches:
            rows = batch.to_pydict()
            for task, b, n, body in zip(*(rows[c] for c in ("task", "b", "n", "body"))):
                held.setdefault(task, {}).setdefault(b, []).append((n, body))
        for task in sorted(held):
            parts = held.pop(task)
            if all(b in parts for b in pairs[task]):
                blocks = {b: make(parts[b]) for b in set(pairs[task])}
                share = (task * shares // len(pairs),) if shares > 1 else ()
                for columns in give(*(blocks[b] for b in pairs[task]), *share):
                    yield pa.RecordBatch.from_arrays([pa.array(np.asarray(c, np.int64)) for c in columns], names=names)

    return run


def _dealt(sent: DataFrame, blocks: int, ends: int, give, schema: str, make=_Block, shares: int = 1) -> DataFrame:
    pairs = list(combinations_with_replacement(range(blocks), ends)) * shares
    targets = [[t for t, p in enumerate(pairs) if b in p] for b in range(blocks)]
    lists = sent.mapInArrow(_packer(targets), "task int, b int, n long, body binary")
    return lists.repartitionById(len(pairs), "task").mapInArrow(_runner(pairs, give, [f.split()[0] for f in schema.split(", ")], make, shares), schema)


# --- results -------------------------------------------------------------------------------------

def degrees(rows: DataFrame, group: str, item: str, mod: int = 0, most_rows: int | None = None) -> DataFrame:
    """(i, lower, upper, mix) of every item that shares a group with another, from rows (group, item): its neighbours with smaller and
    with larger ids, and the sum of i * neighbour % mod over the larger ones (0 without ``mod``)."""
    return _dealt(*_blocks(rows, group, item, most_rows or ROWS), 1, lambda b: _degrees(b, mod), DEGREES)


def triangles(rows: DataFrame, group: str, item: str, most_rows: int | None = None) -> DataFrame:
    """(v1, triangles, sum_v2, sum_v3): for every smallest vertex its triangles v1 < v2 < v3 and sums of their other ends, from rows (group, item)."""
    return _dealt(*_blocks(rows, group, item, most_rows or ROWS), 2, _pair, TRIANGLES).groupBy(F.col("i").alias("v1")).agg(
        F.sum("n").alias("triangles"), F.sum("s2").alias("sum_v2"), F.sum("s3").alias("sum_v3")).where("triangles > 0")


def listed(rows: DataFrame, group: str, item: str, most_rows: int = 1) -> DataFrame:
    """(v1, v2, v3), v1 < v2 < v3: every triangle once, from rows (group, item)."""
    return _dealt(*_near_blocks(rows, group, item, most_rows), 1, _listed, ROW, _Near, SHARES)


def cliques4(rows: DataFrame, group: str, item: str, most_rows: int | None = None) -> DataFrame:
    """(m1, cliques): for every smallest vertex that has any its cliques of four, from rows (group, item)."""
    return _dealt(*_near_blocks(rows, group, item, most_rows or CLIQUE_ROWS), 1, _cliques, CLIQUES, _Near)


def profile(degrees: DataFrame) -> DataFrame:
    """One row (n, m, max_deg, wedges) of ``degrees``, as ``measures.profile``."""
    deg = F.col("lower") + F.col("upper")
    return degrees.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("upper"), F.lit(0)).alias("m"), F.coalesce(F.max(deg), F.lit(0)).alias("max_deg"),
                       F.coalesce(F.sum((deg * (deg - 1) / 2).cast("long")), F.lit(0)).alias("wedges"))


def standard_wedges(degrees: DataFrame) -> DataFrame:
    """One row (m, wedges) of ``degrees``: edges, and paths of two ascending edges."""
    return degrees.agg(F.coalesce(F.sum("upper"), F.lit(0)).alias("m"), F.coalesce(F.sum(F.col("lower") * F.col("upper")), F.lit(0)).alias("wedges"))
