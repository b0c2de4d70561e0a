"""Vertex colours 1..q.

``hash_colour`` and ``md5_colour`` are pure functions of (vertex, seed): no table, no join, the same on every
machine and after every retry.  ``rand_colour`` draws independently and therefore has to be written before
it is used; ``balanced_colour`` makes classes of equal size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HASH_BUCKETS = 4096


def hash_colour(v: Column, q: int, seed: int = 7) -> Column:
    return (F.pmod(F.xxhash64(v.cast("long"), F.lit(seed).cast("long")), F.lit(q)) + 1).cast("int")


def md5_colour(v: Column, q: int, seed: int = 7) -> Column:
    """Portable: the first eight hex digits of md5 of "seed:vertex", modulo q, plus 1."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), v.cast("string")).cast("binary"))
    return (F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") % q + 1).cast("int")


PURE = {"hash": hash_colour, "md5": md5_colour}


def md5_colour_sql(v: str, q: int, seed: int = 7) -> str:
    """The same colour as a DuckDB expression."""
    return f"(('0x' || substr(md5('{seed}:' || {v}), 1, 8))::BIGINT % {q} + 1)"


def rand_colour(vertices: DataFrame, q: int, seed: int, path: str | None) -> DataFrame:
    """(i, colour) drawn uniformly, frozen at ``path``.

    A random draw changes when a partition is computed again, so a frame that isn't written is refused.
    """
    if not path:
        raise ValueError("a random colouring must be written: give a path that all executors share")
    vertices.select("i", (F.floor(F.rand(seed) * q) + 1).cast("int").alias("colour")).write.mode("overwrite").parquet(path)
    return vertices.sparkSession.read.schema("i long, colour int").parquet(path)


def balanced_colour(vertices: DataFrame, q: int, seed: int = 7) -> DataFrame:
    """(i, colour) with class sizes that differ by one at most.

    Vertices are ranked by hash without a global sort: counts of hash buckets give each bucket its first
    position, and a window ranks inside the bucket.
    """
    h = F.xxhash64(F.col("i"), F.lit(seed).cast("long"))
    placed = vertices.select("i", h.alias("h")).withColumn("bucket", F.pmod(F.col("h"), F.lit(HASH_BUCKETS)))
    before = (placed.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
              .withColumn("first", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))))
    rank = F.row_number().over(Window.partitionBy("bucket").orderBy("h", "i"))
    return (placed.withColumn("r", rank).join(before.select("bucket", "first"), "bucket")
            .select("i", ((F.col("first") + F.col("r") - 1) % q + 1).cast("int").alias("colour")))
