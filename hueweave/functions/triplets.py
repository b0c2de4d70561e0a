"""Cells: one per ordered triplet of colours, numbered 1..q^3."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def cell_id(c1: Column, c2: Column, c3: Column, q: int) -> Column:
    return (((c1 - 1) * q + (c2 - 1)) * q + c3).cast("int")


def decode(machine: Column, q: int) -> tuple[Column, Column, Column]:
    m = machine - 1
    return (F.floor(m / (q * q)) + 1).cast("int"), (F.floor(m / q) % q + 1).cast("int"), (m % q + 1).cast("int")


def table(spark: SparkSession, q: int) -> DataFrame:
    """(machine, c1, c2, c3), q^3 rows."""
    machine = (F.col("id") + 1).cast("int")
    c1, c2, c3 = decode(machine, q)
    return spark.range(q ** 3).select(machine.alias("machine"), c1.alias("c1"), c2.alias("c2"), c3.alias("c3"))


def of_colours(colours: DataFrame, q: int) -> DataFrame:
    """(machine, c1, c2, c3): the cells of the colours of a frame (colour), q^3 at most."""
    x = colours.distinct()
    c1, c2, c3 = (x.select(F.col("colour").alias(c)) for c in ("c1", "c2", "c3"))
    return c1.crossJoin(c2).crossJoin(c3).select(cell_id(F.col("c1"), F.col("c2"), F.col("c3"), q).alias("machine"), "c1", "c2", "c3")


def colours_within(k: Column) -> Column:
    """The largest q with q^3 <= k."""
    return F.floor(F.cbrt(k) + 1e-9).cast("long")


def colours_for(k: int, strict: bool = True) -> int:
    """q with q^3 = k; where k is no cube, an error or the largest q with q^3 <= k."""
    if k < 1:
        raise ValueError("k must be at least 1")
    q = 1
    while (q + 1) ** 3 <= k:
        q += 1
    if strict and q ** 3 != k:
        raise ValueError(f"k = {k} is no cube; the next below is {q ** 3}")
    return q
