"""Sessions and settings."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import SparkSession

#: Lets a join on (cell, vertex) use a partitioning by cell alone, see ``operators.layout``.
CO_PARTITION = "spark.sql.requireAllClusterKeysForCoPartition"


def local_session(cores: int = 8, partitions: int = 8) -> SparkSession:
    """A session for tests and benchmarks on one machine."""
    return (SparkSession.builder.master(f"local[{cores}]").appName("hueweave")
            .config("spark.sql.shuffle.partitions", str(partitions)).config("spark.sql.adaptive.enabled", "true")
            .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
            .config("spark.sql.session.timeZone", "UTC").getOrCreate())


@contextmanager
def settings(spark: SparkSession, conf: dict[str, str]):
    """Runtime settings that hold inside the block, for actions (not for frames that run later)."""
    before = {k: spark.conf.get(k, None) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        yield spark
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def co_partitioned(spark: SparkSession):
    """Block in which cell-local joins keep the partitioning by cell."""
    return settings(spark, {CO_PARTITION: "false"})
