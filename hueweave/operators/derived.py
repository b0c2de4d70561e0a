"""Results built on triangles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import edges as ed


def count(triangles: DataFrame) -> DataFrame:
    return triangles.agg(F.count(F.lit(1)).alias("triangles"))


def total(counts: DataFrame) -> DataFrame:
    """One row (triangles) of counts (.., n)."""
    return counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("triangles"))


def exists(triangles: DataFrame) -> DataFrame:
    """One row (found): whether there is a triangle; stops at the first."""
    return triangles.limit(1).agg((F.count(F.lit(1)) > 0).alias("found"))


def per_vertex(triangles: DataFrame) -> DataFrame:
    """(i, triangles) for every vertex in a triangle."""
    return triangles.select(F.explode(F.array("v1", "v2", "v3")).alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("triangles"))


def edge_support(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """(u, v, support): triangles on every edge, zeros kept."""
    sides = F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a, b in (("v1", "v2"), ("v2", "v3"), ("v1", "v3"))])
    held = triangles.select(F.explode(sides).alias("x")).groupBy("x.u", "x.v").agg(F.count(F.lit(1)).alias("n"))
    return edges.join(held, ["u", "v"], "left").select("u", "v", F.coalesce("n", F.lit(0)).cast("long").alias("support"))


def clustering(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """(i, deg, triangles, coefficient): closed share of each vertex's neighbour pairs; 0 below degree 2."""
    pairs = F.col("deg") * (F.col("deg") - 1) / 2
    return (ed.degrees(edges).join(per_vertex(triangles), "i", "left")
            .select("i", "deg", F.coalesce("triangles", F.lit(0)).cast("long").alias("triangles"))
            .withColumn("coefficient", F.when(F.col("deg") > 1, F.col("triangles") / pairs).otherwise(0.0)))


def global_clustering(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """One row (triangles, wedges, coefficient): three times triangles over wedges."""
    wedges = ed.degrees(edges).agg(F.coalesce(F.sum((F.col("deg") * (F.col("deg") - 1) / 2).cast("long")), F.lit(0)).alias("wedges"))
    return count(triangles).crossJoin(wedges).withColumn("coefficient", F.when(F.col("wedges") > 0, 3 * F.col("triangles") / F.col("wedges")).otherwise(0.0))


def attributed(triangles: DataFrame, attributes: DataFrame, key: str, column: str) -> DataFrame:
    """Triangles with an attribute of each vertex: a1, a2, a3."""
    out = triangles
    for n in (1, 2, 3):
        out = out.join(attributes.select(F.col(key).alias(f"v{n}"), F.col(column).alias(f"a{n}")), f"v{n}", "left")
    return out.select("v1", "v2", "v3", "a1", "a2", "a3")
