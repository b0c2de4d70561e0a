"""Edge preparation.  Arcs are (i, j); edges are (u, v) with u < v, each once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def arcs(e: DataFrame) -> DataFrame:
    """Directed arcs (i, j) as longs: null ends and loops dropped, repeats removed."""
    a, b = e.columns[:2]
    return (e.select(F.col(a).cast("long").alias("i"), F.col(b).cast("long").alias("j"))
            .where("i IS NOT NULL AND j IS NOT NULL AND i <> j").distinct())


def canonicalise(e: DataFrame, once: bool = True) -> DataFrame:
    """Undirected edges (u, v), u < v: null ends and loops dropped, both directions one edge; repeats stay without ``once``."""
    a, b = (F.col(c).cast("long") for c in e.columns[:2])
    half = (e.select(a.alias("a"), b.alias("b")).where("a IS NOT NULL AND b IS NOT NULL AND a <> b")
            .select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")))
    return half.distinct() if once else half


def half_edges(e: DataFrame, canonical: bool = False) -> DataFrame:
    """Canonical edges; with ``canonical`` the caller vouches that ``e`` is (u, v), u < v, each once, and no shuffle is made."""
    a, b = e.columns[:2]
    return e.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")) if canonical else canonicalise(e)


def symmetrise(e: DataFrame) -> DataFrame:
    """Both arcs (i, j) and (j, i) of every edge, in one pass over the input."""
    a, b = e.columns[:2]
    both = F.array(F.struct(F.col(a).alias("i"), F.col(b).alias("j")), F.struct(F.col(b).alias("i"), F.col(a).alias("j")))
    return e.where(F.col(a).isNotNull() & F.col(b).isNotNull()).select(F.explode(both).alias("x")).select(
        F.col("x.i").cast("long").alias("i"), F.col("x.j").cast("long").alias("j")).distinct()


def vertices(e: DataFrame) -> DataFrame:
    """(i): every vertex of an edge."""
    a, b = e.columns[:2]
    return e.select(F.explode(F.array(F.col(a), F.col(b))).alias("i")).where("i IS NOT NULL").distinct()


def degrees(edges: DataFrame) -> DataFrame:
    """(i, deg) of canonical edges."""
    return edges.select(F.explode(F.array("u", "v")).alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("deg"))


def neighbours(edges: DataFrame) -> DataFrame:
    """(i, nb): sorted neighbour sets."""
    return symmetrise(edges).groupBy("i").agg(F.array_sort(F.collect_set("j")).alias("nb"))


def adjacency_matrix(e: DataFrame, most: int = 1000) -> DataFrame:
    """(i, j, x) for all pairs of vertices, x = 1 for an arc; refused beyond ``most`` vertices."""
    a, b = e.columns[:2]
    v = vertices(e)
    if v.count() > most:
        raise ValueError(f"an adjacency matrix is for graphs of at most {most} vertices")
    grid = v.crossJoin(v.select(F.col("i").alias("j")))
    ones = e.select(F.col(a).alias("i"), F.col(b).alias("j")).distinct().withColumn("one", F.lit(1))
    return grid.join(ones, ["i", "j"], "left").select("i", "j", F.coalesce("one", F.lit(0)).alias("x"))
