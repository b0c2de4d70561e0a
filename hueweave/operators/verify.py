"""Checks of results against each other."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.colour import PURE
from ..functions.triplets import cell_id

V = ["v1", "v2", "v3"]


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: n_a, n_b, missing (in b only), extra (in a only), dup_a, dup_b.

    One aggregation over both results instead of two set differences: every triangle with its counts.
    """
    both = a.select(*V, F.lit(1).alias("x"), F.lit(0).alias("y")).unionByName(b.select(*V, F.lit(0).alias("x"), F.lit(1).alias("y")))
    each = both.groupBy(*V).agg(F.sum("x").alias("x"), F.sum("y").alias("y"))
    total = lambda c, name: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(name)
    return each.agg(total(F.col("x"), "n_a"), total(F.col("y"), "n_b"), total((F.col("x") == 0).cast("int"), "missing"), total((F.col("y") == 0).cast("int"), "extra"),
                    total(F.greatest(F.col("x") - 1, F.lit(0)), "dup_a"), total(F.greatest(F.col("y") - 1, F.lit(0)), "dup_b"))


def owner_unique(triangles: DataFrame, q: int, seed: int = 7, method: str = "hash") -> DataFrame:
    """One row: triangles, those in several cells, and those in a cell other than their colours say."""
    k1, k2, k3 = (PURE[method](F.col(c), q, seed) for c in V)
    each = triangles.withColumn("owner", cell_id(k1, k2, k3, q)).groupBy(*V).agg(
        F.count(F.lit(1)).alias("n"), F.max(F.col("machine") != F.col("owner")).cast("int").alias("off"))
    return each.agg(F.count(F.lit(1)).alias("triangles"), F.coalesce(F.sum((F.col("n") > 1).cast("long")), F.lit(0)).alias("in_several"),
                    F.coalesce(F.sum(F.col("off").cast("long")), F.lit(0)).alias("in_wrong"))
