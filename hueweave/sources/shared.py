"""Folders that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_MADE: list[tuple[SparkSession, str]] = []


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh path below ``spark.checkpoint.dir``; a local one only where that is unset and the master is local."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        local = tempfile.mkdtemp(prefix="hueweave-")
        atexit.register(shutil.rmtree, local, True)
        base = f"file://{local}"
    path = f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"
    _MADE.append((spark, path))
    return path


def kept(df: DataFrame, label: str) -> DataFrame:
    """The frame's rows, worked out once and read back; the shuffles behind them can then be dropped from disk."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    df.sparkSession.sparkContext._jvm.System.gc()  # Spark's cleaner removes shuffles that nothing refers to
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Delete what lies at the paths given out so far, once the frames that read them have run."""
    for _, path in [m for m in _MADE if m[0] is spark]:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    _MADE[:] = [m for m in _MADE if m[0] is not spark]


@atexit.register
def _tidy() -> None:
    for spark in list({id(s): s for s, _ in _MADE}.values()):
        try:
            release(spark)
        except Exception:  # Spark has been stopped
            return
