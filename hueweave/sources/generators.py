"""Synthetic graphs in closed form, so that any engine can repeat them.

``ids`` is a frame of one column of longs that takes the place of 0, 1, .. as draws (rmat) or vertices; repeats are dropped.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _md5_int(text: Column, start: int, digits: int) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), start, digits), 16, 10).cast("long")


def _ids(spark: SparkSession, n: int, ids: DataFrame | None) -> DataFrame:
    return spark.range(n) if ids is None else ids.select(F.col(ids.columns[0]).cast("long").alias("id")).where("id IS NOT NULL").distinct()


def rmat(spark: SparkSession, scale: int, edge_factor: int = 8, seed: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """Directed power-law arcs (i, j) over 2^scale vertices, scale <= 32.

    One hex digit of md5 picks the quadrant of each level: 0-8, 9-11, 12-14, 15, that is 9, 3, 3 and 1
    sixteenths.  Loops and repeats are dropped.
    """
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string")).cast("binary"))
    rows = _ids(spark, edge_factor << scale, ids).select(F.substring(digest, 1, scale).alias("h"))
    hexes = "0123456789abcdef"
    i = F.conv(F.translate("h", hexes, "0" * 12 + "1" * 4), 2, 10).cast("long")
    j = F.conv(F.translate("h", hexes, "0" * 9 + "111" + "000" + "1"), 2, 10).cast("long")
    return rows.select(i.alias("i"), j.alias("j")).where("i <> j").distinct()


def linear(spark: SparkSession, n: int, c: int = 10, ids: DataFrame | None = None) -> DataFrame:
    """Directed arcs whose out-degree grows linearly with the vertex: v has v // c + 1 of them, evenly spaced."""
    deg = F.floor(F.col("i") / c).cast("long") + 1
    rows = _ids(spark, n, ids).select(F.col("id").alias("i")).select("i", deg.alias("d"), F.explode(F.sequence(F.lit(1).cast("long"), deg)).alias("x"))
    step = F.greatest(F.floor(F.lit(n) / F.col("d")).cast("long"), F.lit(1).cast("long"))
    return rows.select("i", F.pmod(F.col("i") + F.col("x") * step, F.lit(n)).alias("j")).where("i <> j").distinct()


def geometric(spark: SparkSession, n: int, r: int = 4096, seed: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """Edges (u, v) between points closer than r on a 65536 x 65536 grid (integers only).

    Points fall into squares of side r; a point meets the points of its own and the eight squares around by an
    equi-join.
    """
    text = F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"))
    p = _ids(spark, n, ids).select("id", _md5_int(text, 1, 4).alias("x"), _md5_int(text, 5, 4).alias("y"))
    p = p.withColumn("cx", F.floor(F.col("x") / r)).withColumn("cy", F.floor(F.col("y") / r))
    around = F.array(*[F.struct((F.col("cx") + a).alias("cx"), (F.col("cy") + b).alias("cy")) for a in (-1, 0, 1) for b in (-1, 0, 1)])
    left = p.select(F.col("id").alias("u"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.explode(around).alias("c")).select("u", "x1", "y1", "c.cx", "c.cy")
    near = left.join(p.select(F.col("id").alias("v"), "x", "y", "cx", "cy"), ["cx", "cy"]).where("u < v")
    dx, dy = F.col("x") - F.col("x1"), F.col("y") - F.col("y1")
    return near.where(dx * dx + dy * dy <= F.lit(r * r)).select("u", "v")


def clique(spark: SparkSession, n: int, ids: DataFrame | None = None) -> DataFrame:
    pairs = _ids(spark, n, ids).select(F.explode(F.sequence(F.lit(0).cast("long"), F.col("id"))).alias("u"), F.col("id").alias("v")).where("u < v")
    return pairs if ids is None else pairs.join(_ids(spark, n, ids).withColumnRenamed("id", "u"), "u", "left_semi").select("u", "v")


def star(spark: SparkSession, n: int, ids: DataFrame | None = None) -> DataFrame:
    return _ids(spark, n, ids).where("id > 0").select(F.lit(0).cast("long").alias("u"), F.col("id").alias("v"))
