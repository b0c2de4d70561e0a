"""Physical layout of cell rows: one shuffle by cell, then joins without another.

``id`` is the layout that queries use: cell number modulo partitions is the partition, so cells are dealt evenly
and a join with the cell among its keys needs no further exchange.  A bucketed table hashes its key instead:
there a cell gets the surrogate key ``mk``, a small integer whose hash falls on the wanted bucket, and joins keep
the bucketing only while ``spark.sql.requireAllClusterKeysForCoPartition`` is false, which
``session.co_partitioned`` sets for the actions in its block.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Numbers tried for every surrogate key wanted; a partition stays short of keys with a probability of about exp(-64).
TRIES = 64


def surrogate_table(spark: SparkSession, k: int, partitions: int) -> DataFrame:
    """(machine, mk) for cells 1..k: the hash of ``mk`` falls on partition (machine - 1) modulo ``partitions``.

    Numbers are sorted out by partition on the executors; nothing is collected.
    """
    need = -(-k // partitions)
    x = F.col("id").cast("int")
    tried = spark.range(TRIES * partitions * need).select(x.alias("mk"), F.pmod(F.hash(x), F.lit(partitions)).alias("p"))
    dealt = tried.groupBy("p").agg(F.slice(F.array_sort(F.collect_list("mk")), 1, need).alias("keys"))
    return dealt.select("p", F.posexplode("keys").alias("n", "mk")).select((F.col("n") * partitions + F.col("p") + 1).alias("machine"), "mk").where(F.col("machine") <= k)


def with_surrogate(cells: DataFrame, k: int, partitions: int) -> DataFrame:
    """Adds ``mk``, joined from a table of k rows."""
    return cells.join(surrogate_table(cells.sparkSession, k, partitions), "machine")


def by_cell(cells: DataFrame, k: int, partitions: int | None = None, how: str = "id") -> DataFrame:
    """Cell rows sent to their partition: 'id' (cell number modulo partitions), 'surrogate', 'hash' or 'range'."""
    partitions = partitions or k
    if how == "id":
        return cells.repartitionById(partitions, "machine")
    if how == "surrogate":
        return with_surrogate(cells, k, partitions).repartition(partitions, "mk")
    if how == "hash":
        return cells.repartition(partitions, "machine")
    if how == "range":
        return cells.withColumn("segment", segment_value(F.col("machine"), k)).repartitionByRange(partitions, "segment")
    raise ValueError(f"unknown layout {how}")


def segment_value(machine: Column, k: int) -> Column:
    """Linear map of cell numbers to the range of 32-bit hashes; a node owns a slice of that range."""
    return F.floor((machine - 1) * F.lit(2 ** 32) / F.lit(k)).cast("long")


def write_cells(cells: DataFrame, table: str, k: int, partitions: int | None = None, path: str | None = None) -> DataFrame:
    """Bucketed table of cell rows, sorted by (i, j) in each bucket; equal neighbours run-length encode.

    With ``path`` the files lie there and the catalogue has no more than their description."""
    partitions = partitions or k
    writer = with_surrogate(cells, k, partitions).repartition(partitions, "mk").write.mode("overwrite").format("parquet")
    (writer.option("path", path) if path else writer).bucketBy(partitions, "mk").sortBy("i", "j").saveAsTable(table)
    return cells.sparkSession.table(table)


def write_edges_twice(edges: DataFrame, table: str, buckets: int, by: tuple[str, str] = ("v", "u"), path: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Two copies of the edge table, bucketed by different ends, for self-joins without a shuffle of the first join."""
    out = []
    for n, key in enumerate(by, 1):
        writer = edges.repartition(buckets, key).write.mode("overwrite").format("parquet")
        (writer.option("path", f"{path}/{n}") if path else writer).bucketBy(buckets, key).sortBy(key).saveAsTable(f"{table}_{n}")
        out.append(edges.sparkSession.table(f"{table}_{n}"))
    return out[0], out[1]
