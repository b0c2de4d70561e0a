"""Baselines: self-joins of the edge table, plain and rebalanced."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import edges as ed
from .placement import home_machine

OUT = ["v1", "v2", "v3"]


def _side(e: DataFrame, a: str, b: str, *more: str) -> DataFrame:
    x, y = e.columns[:2]
    return e.select(F.col(x).alias(a), F.col(y).alias(b), *more)


def three_join(e: DataFrame) -> DataFrame:
    """Three joins of all arcs that close on the first side again; every rotation is formed, then one kept."""
    arcs = ed.symmetrise(ed.canonicalise(e))
    paths = _side(arcs, "a", "b").join(_side(arcs, "b", "c"), "b").join(_side(arcs, "c", "d"), "c").where("a = d")
    again = _side(arcs, "a2", "b2")
    back = paths.join(again, (F.col("d") == F.col("a2")) & (F.col("b") == F.col("b2")), "left_semi")
    s = F.array_sort(F.array("a", "b", "c"))
    return back.where("a <> c").select(s[0].alias("v1"), s[1].alias("v2"), s[2].alias("v3")).distinct()


def two_join(e: DataFrame, mode: str = "undirected", canonical: bool = False) -> DataFrame:
    """Two joins: paths of two ascending edges, then the closing edge on both ends."""
    if mode == "undirected":
        half = ed.half_edges(e, canonical)
        return close(_side(half, "v1", "v2").join(_side(half, "v2", "v3"), "v2"), half)
    arcs = ed.arcs(e)
    up = arcs.where("i < j")
    second = up if mode == "ascending_cycle" else arcs
    paths = _side(up, "v1", "v2").join(_side(second, "v2", "v3"), "v2").where("v3 > v1 AND v3 <> v2")
    return paths.join(_side(arcs.where("i > j"), "v3", "v1"), ["v1", "v3"], "left_semi").select(*OUT)


def close(paths: DataFrame, half: DataFrame) -> DataFrame:
    return paths.join(_side(half, "v1", "v3"), ["v1", "v3"], "left_semi").select(*OUT)


def two_join_tables(first: DataFrame, second: DataFrame) -> DataFrame:
    """The same on two copies of the edge table with layouts of their own (``layout.write_edges_twice``)."""
    return close(_side(first, "v1", "v2").join(_side(second, "v2", "v3"), "v2"), second)


def rebalanced(e: DataFrame, how: str = "round_robin", partitions: int | None = None, heavy: int = 1000, canonical: bool = False) -> DataFrame:
    """Two joins after a balancing step.

    round_robin: rows are spread evenly first, without a key.  wedge_salt: centres with more than ``heavy``
    paths get salts in proportion to their paths; first sides are dealt over the salts and second sides
    copied to each, so that no task forms much more than its share.
    """
    half = ed.half_edges(e, canonical)
    if how == "round_robin":
        n = partitions or int(e.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        even = half.repartition(n)
        return close(_side(even, "v1", "v2").join(_side(even, "v2", "v3"), "v2"), half)
    if how != "wedge_salt":
        raise ValueError(f"unknown rebalancing {how}")
    inward = half.groupBy(F.col("v").alias("v2")).agg(F.count(F.lit(1)).alias("d_in"))
    outward = half.groupBy(F.col("u").alias("v2")).agg(F.count(F.lit(1)).alias("d_out"))
    salts = (inward.join(outward, "v2").withColumn("salts", F.ceil(F.col("d_in") * F.col("d_out") / F.lit(heavy)).cast("int"))
             .where("salts > 1").select("v2", F.least("salts", F.lit(1024)).alias("salts")))
    n = F.coalesce("salts", F.lit(1))
    left = _side(half, "v1", "v2").join(salts, "v2", "left").select("v1", "v2", F.pmod(F.xxhash64("v1"), n).cast("int").alias("salt"))
    right = _side(half, "v2", "v3").join(salts, "v2", "left").select("v2", "v3", F.explode(F.sequence(F.lit(0), n - 1)).alias("salt"))
    return close(left.join(right, ["v2", "salt"]), half)


def home_local(e: DataFrame, k: int, seed: int = 7, method: str = "hash", canonical: bool = False) -> DataFrame:
    """(machine, v1, v2, v3) as found on each vertex's home from its neighbourhood: up to three copies of a triangle."""
    half = ed.half_edges(e, canonical)
    arcs = home_machine(ed.symmetrise(half), k, seed, method)
    left = arcs.select("machine", F.col("i").alias("c"), F.col("j").alias("a"))
    pairs = left.join(arcs.select("machine", F.col("i").alias("c"), F.col("j").alias("b")), ["machine", "c"]).where("a < b")
    closed = pairs.join(_side(half, "a", "b"), ["a", "b"], "left_semi")
    s = F.array_sort(F.array("a", "b", "c"))
    return closed.select("machine", s[0].alias("v1"), s[1].alias("v2"), s[2].alias("v3"))


def degree_ordered(e: DataFrame, canonical: bool = False) -> DataFrame:
    """Two joins with edges directed from lower to higher (degree, id): no centre has more than sqrt(2m) out-edges."""
    half = ed.half_edges(e, canonical)
    deg = ed.degrees(half)
    both = (half.join(deg.select(F.col("i").alias("u"), F.col("deg").alias("du")), "u").join(deg.select(F.col("i").alias("v"), F.col("deg").alias("dv")), "v"))
    keep = F.struct("du", "u") < F.struct("dv", "v")
    out = both.select(F.when(keep, F.col("u")).otherwise(F.col("v")).alias("x"), F.when(keep, F.col("v")).otherwise(F.col("u")).alias("y"))
    pairs = (out.select("x", F.col("y").alias("a")).join(out.select("x", F.col("y").alias("b")), "x").where("a < b"))
    closed = pairs.join(_side(half, "a", "b"), ["a", "b"], "left_semi")
    s = F.array_sort(F.array("x", "a", "b"))
    return closed.select(s[0].alias("v1"), s[1].alias("v2"), s[2].alias("v3"))
