"""Incremental triangles: every micro-batch adds the triangles that its new edges complete.

The store holds edges and triangles in one folder per batch id, written once and replaced when a batch is
replayed, so results are exactly-once.  Windowed triangles are batch-like: edges fall into time windows,
and triangles form among the edges of a window.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import edges as ed

EDGES, TRIANGLES = "u long, v long, batch long", "v1 long, v2 long, v3 long, batch long"


class Store:
    """Edge and triangle tables below ``path``, partitioned by batch."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _read(self, name: str, schema: str) -> DataFrame:
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        if not where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(where):
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(f"{self.path}/{name}")

    def edges(self) -> DataFrame:
        return self._read("edges", EDGES)

    def triangles(self) -> DataFrame:
        return self._read("triangles", TRIANGLES)

    def add(self, batch: DataFrame, batch_id: int) -> None:
        """Merge one micro-batch; a repeated batch id replaces what it wrote before."""
        old = self.edges().where(F.col("batch") < batch_id).select("u", "v")
        new = ed.canonicalise(batch).join(old, ["u", "v"], "left_anti")
        self._write(new, "edges", batch_id)
        fresh = self.spark.read.schema("u long, v long").parquet(f"{self.path}/edges/batch={batch_id}")
        self._write(completed(old, fresh), "triangles", batch_id)

    def _write(self, df: DataFrame, name: str, batch_id: int) -> None:
        df.write.mode("overwrite").parquet(f"{self.path}/{name}/batch={batch_id}")


def completed(old: DataFrame, new: DataFrame) -> DataFrame:
    """Triangles of old and new edges with at least one new edge, each once.

    The first new side in the order (v1,v2), (v2,v3), (v1,v3) carries the triangle: sides before it are
    old, sides after it either.
    """
    every = old.unionByName(new)
    side = lambda e, a, b: e.select(F.col("u").alias(a), F.col("v").alias(b))
    parts = ((new, every, every), (old, new, every), (old, old, new))
    out = None
    for one, two, three in parts:
        found = side(one, "v1", "v2").join(side(two, "v2", "v3"), "v2").join(side(three, "v1", "v3"), ["v1", "v3"], "left_semi").select("v1", "v2", "v3")
        out = found if out is None else out.unionByName(found)
    return out


def incremental(stream: DataFrame, store: Store, checkpoint: str):
    """Start the streaming query over a stream of (a, b) edges."""
    return stream.writeStream.option("checkpointLocation", checkpoint).foreachBatch(lambda df, n: store.add(df, n))


def windowed_edges(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, u, v) from events(ts, a, b): edges of each tumbling or sliding window; on a stream, edges later
    than the watermark are dropped."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).where("a IS NOT NULL AND b IS NOT NULL AND a <> b")
    timed = timed.withWatermark("ts", late) if events.isStreaming else timed
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return timed.select(w.alias("w"), F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).groupBy("w", "u", "v").agg(
        F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "u", "v")


def windowed_triangles(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, v1, v2, v3): triangles among the edges of each window (batch)."""
    e = windowed_edges(events, size, slide)
    side = lambda a, b: e.select("start", F.col("u").alias(a), F.col("v").alias(b))
    return side("v1", "v2").join(side("v2", "v3"), ["start", "v2"]).join(side("v1", "v3"), ["start", "v1", "v3"], "left_semi").select("start", "v1", "v2", "v3")


#: Bytes of the bits of a window's adjacency that are held at once.
HELD = 1 << 26
#: Groups of a table of all their sets at most; members from which it is used; pairs of sets looked at together.
TABLE_GROUPS, FEW, PAIRS = 24, 512, 1 << 19


def _group_triangles(group: np.ndarray, member: np.ndarray) -> int:
    """Triangles among members of which any two share a group."""
    _, g = np.unique(group, return_inverse=True)
    names, a = np.unique(member, return_inverse=True)
    if len(names) >= FEW and g.max() < TABLE_GROUPS:
        return _by_table(g, a, len(names))
    return _by_bits(g, a, len(names))


def _by_table(g: np.ndarray, a: np.ndarray, n: int) -> int:
    """Of few groups: members with the same set of groups are one, and a table has how many members lie within each set of groups.

    Triples that share groups pairwise are all triples but those with a pair apart, by inclusion and exclusion over the pairs."""
    bits = int(g.max()) + 1
    own = np.zeros(n, np.int64)
    np.bitwise_or.at(own, a, np.int64(1) << g)
    sets, size = np.unique(own, return_counts=True)
    within = np.zeros(1 << bits, np.int32)
    within[sets] = size
    for k in range(bits):
        halves = within.reshape(-1, 2, 1 << k)
        halves[:, 1] += halves[:, 0]
    every = (1 << bits) - 1
    apart = within[every ^ sets].astype(np.int64)  # members without a common group
    one, two, three = int((size * apart).sum()), 0, 0
    two = sum(int(f) * int(x) ** 2 for f, x in zip(size, apart))
    step = max(1, PAIRS // len(sets))
    for s in range(0, len(sets), step):
        x, y = np.nonzero((sets[s: s + step, None] & sets) == 0)
        x += s
        both = within[every ^ (sets[x] | sets[y])] * size[y]
        three += sum(int(f) * int(t) for f, t in zip(size[s: s + step], np.bincount(x - s, both, len(sets[s: s + step]))))  # below 2^53
    triples, pairs = n ** 3 - 3 * n * one + 3 * two - three, n * n - one  # ordered, repeats of a member counted
    return (triples - 3 * pairs + 2 * n) // 6


def _by_bits(g: np.ndarray, a: np.ndarray, n: int) -> int:
    """Rows of bits, one AND an edge."""
    of_group = np.zeros((int(g.max()) + 1, n), bool)
    of_group[g, a] = True
    masks = np.packbits(of_group, axis=1)
    order = np.argsort(a, kind="stable")
    cuts = np.searchsorted(a[order], np.arange(n + 1))
    groups = [np.unique(g[order[cuts[u]: cuts[u + 1]]]) for u in range(n)]
    total, width = 0, max(1, HELD // n)
    for start in range(0, masks.shape[1], width):
        part = masks[:, start: start + width]
        rows = np.stack([np.bitwise_or.reduce(part[groups[u]], axis=0) for u in range(n)])
        own = np.arange(start * 8, min(n, (start + width) * 8))
        rows[own, own // 8 - start] &= ~(128 >> (own % 8)).astype(np.uint8)  # no loops
        for u in range(n):
            later = np.flatnonzero(of_group[groups[u], u + 1:].any(axis=0)) + u + 1
            total += sum(int(np.bitwise_count(rows[later[k: k + 4096]] & rows[u]).sum(dtype=np.int64)) for k in range(0, len(later), 4096))
    return total // 3


def window_group_triangles(rows: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, triangles) of windows that have any, from rows (ts, group, member): members of a group are linked, groups lie within windows (batch).

    The same as ``windowed_triangles`` of all pairs, which are never formed; a window is one task."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    dealt = rows.where("ts IS NOT NULL AND member IS NOT NULL").select(w.start.alias("start"), F.col("group").cast("long").alias("group"), F.col("member").cast("long").alias("member")).distinct()

    def count(table: pa.Table) -> pa.Table:
        n = _group_triangles(table.column("group").to_numpy(), table.column("member").to_numpy())
        return pa.table({"start": table.column("start")[:1], "triangles": pa.array([n])})

    return dealt.groupBy("start").applyInArrow(count, "start timestamp, triangles long").where("triangles > 0")
