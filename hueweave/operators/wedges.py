"""Connected triples: wedges, open triads, recommendations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .edges import symmetrise


def wedges(edges: DataFrame) -> DataFrame:
    """(a, v, b): paths of two edges with centre v and a < b."""
    arcs = symmetrise(edges)
    left = arcs.select(F.col("i").alias("v"), F.col("j").alias("a"))
    return left.join(arcs.select(F.col("i").alias("v"), F.col("j").alias("b")), "v").where("a < b").select("a", "v", "b")


def _closing(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("u").alias("a"), F.col("v").alias("b"))


def open_triads(edges: DataFrame) -> DataFrame:
    """Wedges whose ends are not joined."""
    return wedges(edges).join(_closing(edges), ["a", "b"], "left_anti").select("a", "v", "b")


def closed_triples(edges: DataFrame) -> DataFrame:
    """Wedges whose ends are joined: three for every triangle."""
    return wedges(edges).join(_closing(edges), ["a", "b"], "left_semi").select("a", "v", "b")


def recommend(edges: DataFrame, top_k: int = 3) -> DataFrame:
    """(user, friend, common, rank): unjoined pairs by common neighbours, ties by id, ``top_k`` a user."""
    pairs = open_triads(edges).groupBy("a", "b").agg(F.count(F.lit(1)).alias("common"))
    both = pairs.select(F.explode(F.array(F.struct(F.col("a").alias("user"), F.col("b").alias("friend"), "common"),
                                          F.struct(F.col("b").alias("user"), F.col("a").alias("friend"), "common"))).alias("x")).select("x.*")
    order = Window.partitionBy("user").orderBy(F.desc("common"), "friend")
    return both.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top_k)
