"""Text edge lists and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _parsed(spark: SparkSession, path: str, sep: str | None, comment: tuple[str, ...]) -> DataFrame:
    lines = spark.read.text(path).select(F.trim("value").alias("line"))
    for mark in comment:
        lines = lines.where(~F.startswith("line", F.lit(mark)))
    parts = F.split("line", sep or r"[\s,;]+")
    number = lambda k: F.try_element_at(parts, F.lit(k)).try_cast("long")
    return lines.where("line <> ''").select(number(1).alias("i"), number(2).alias("j"), "line")


def read_edge_list(spark: SparkSession, path: str, sep: str | None = None, comment: tuple[str, ...] = ("#", "%")) -> DataFrame:
    """Arcs (i, j) of a text file: two ids a line, further fields ignored, comments and malformed lines left out.

    ``sep`` is a regular expression; by default white space, commas and semicolons separate.
    """
    return _parsed(spark, path, sep, comment).where("i IS NOT NULL AND j IS NOT NULL").select("i", "j")


def malformed(spark: SparkSession, path: str, sep: str | None = None, comment: tuple[str, ...] = ("#", "%")) -> DataFrame:
    """Lines that are neither comments nor two ids."""
    return _parsed(spark, path, sep, comment).where("i IS NULL OR j IS NULL").select("line")


def write_edge_list(edges: DataFrame, path: str, sep: str = "\t") -> None:
    edges.select(F.concat_ws(sep, *[F.col(c).cast("string") for c in edges.columns[:2]]).alias("value")).write.mode("overwrite").text(path)


def write_triangles(triangles: DataFrame, path: str) -> None:
    """Parquet; one folder per cell where the cells are known."""
    writer = triangles.write.mode("overwrite")
    (writer.partitionBy("machine") if "machine" in triangles.columns else writer).parquet(path)


def write_measures(measures: DataFrame, path: str, kind: str = "csv") -> None:
    """A table of measures (a row per cell or less) as one CSV or JSON file."""
    writer = measures.coalesce(1).write.mode("overwrite")
    writer.option("header", True).csv(path) if kind == "csv" else writer.json(path)


def consume(df: DataFrame) -> None:
    """Run a plan to its last row and keep nothing: the sink of timings."""
    df.write.format("noop").mode("overwrite").save()
