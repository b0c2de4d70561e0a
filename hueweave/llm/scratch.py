"""Shared scratch space: written tables that cut lineage and outlive a lost executor.

Everything temporary goes below ``spark.checkpoint.dir``, the folder that driver and executors
share.  Only where the session names none (tests, local runs) a folder of the local machine is used,
and only with a local master.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}
_OPEN: list["Workspace"] = []
_OWNER: list[str] = [""]

#: Largest Arrow batch handed to Python, in bytes: bounds worker memory when texts are very long.
ARROW_BATCH_BYTES = 8 << 20
ARROW_BATCH_ROWS = 2000


def shared_dir(spark: SparkSession) -> str:
    """Folder that all executors reach: ``spark.checkpoint.dir``, or a local one under a local master."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = option.get() if option.isDefined() else None
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        path = tempfile.mkdtemp(prefix="scratch-")
        atexit.register(shutil.rmtree, path, True)
        _OWN[app] = f"file://{path}"
    return _OWN[app]


def bound_arrow_batches(spark: SparkSession) -> None:
    """Cap Arrow batches by bytes and rows.

    Frames run after the operator has returned, so these two runtime settings of the session stay changed; a lower
    value of the user's stays as it is."""
    for key, most in (("spark.sql.execution.arrow.maxBytesPerBatch", ARROW_BATCH_BYTES),
                      ("spark.sql.execution.arrow.maxRecordsPerBatch", ARROW_BATCH_ROWS)):
        try:
            now = int("".join(c for c in str(spark.conf.get(key, "0")) if c.isdigit()) or 0)
        except Exception:  # a version without this setting
            continue
        if now <= 0 or now > most:
            spark.conf.set(key, str(most))


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _tidy() -> None:
    """Workspaces whose results nobody released go when the process ends, if its Spark still runs."""
    for space in list(_OPEN):
        try:
            space.close()
        except Exception:  # Spark has been stopped: what is left below spark.checkpoint.dir is the cluster's to clear
            return


class Workspace:
    """Named Parquet tables of one operator run, all below one folder."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        self.owner = _OWNER[-1]
        bound_arrow_batches(spark)
        _OPEN.append(self)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def put(self, df: DataFrame, name: str) -> DataFrame:
        """Write and read back: later plans start from files, whatever becomes of the executors."""
        df.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names:
            delete(self.spark, self.path(name))

    def close(self) -> None:
        delete(self.spark, self.root)
        if self in _OPEN:
            _OPEN.remove(self)


@contextmanager
def owned(owner: str):
    """Workspaces that are opened inside the block belong to ``owner``."""
    _OWNER.append(owner)
    try:
        yield
    finally:
        _OWNER.pop()


def release(owner: str) -> None:
    """Delete the owner's open workspaces, once its results are written elsewhere."""
    for space in [w for w in _OPEN if w.owner == owner]:
        space.close()
