"""Textbook baselines for small graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import edges as ed
from . import twins


def vertex_triples(e: DataFrame, most: int = 300) -> DataFrame:
    """All ascending vertex triples, three edge tests each; refused beyond ``most`` vertices."""
    half = ed.canonicalise(e)
    v = ed.vertices(half)
    if v.count() > most:
        raise ValueError(f"the cubic baseline is for graphs of at most {most} vertices")
    triples = (v.select(F.col("i").alias("v1")).crossJoin(v.select(F.col("i").alias("v2"))).where("v1 < v2")
               .crossJoin(v.select(F.col("i").alias("v3"))).where("v2 < v3"))
    for a, b in (("v1", "v2"), ("v2", "v3"), ("v1", "v3")):
        triples = triples.join(half.select(F.col("u").alias(a), F.col("v").alias(b)), [a, b], "left_semi")
    return triples.select("v1", "v2", "v3")


def neighbour_exchange(e: DataFrame) -> DataFrame:
    """Vertices send their later neighbours along their edges, receivers intersect."""
    half = ed.canonicalise(e)
    later = half.groupBy("u").agg(F.collect_set("v").alias("nb"))
    sent = half.join(later, "u").select("u", "v", "nb")
    got = sent.join(later.select(F.col("u").alias("v"), F.col("nb").alias("own")), "v")
    return got.select(F.col("u").alias("v1"), F.col("v").alias("v2"), F.explode(F.array_intersect("nb", "own")).alias("v3"))


def neighbour_exchange_in_groups(rows: DataFrame, group: str, item: str) -> DataFrame:
    """``neighbour_exchange`` for the graph that links all items of a group: items with the same groups send their neighbours'
    groups once and receive once, and no edge becomes a row."""
    return twins.listed(rows, group, item)
