"""Bounded, repeatable samples of labelled documents, and single-task fitting on them."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def crc_split(doc_id, parts: int):
    """Remainder of crc32 of the document id as text: the held-out rule of the classifiers."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(parts))


#: Longest text of the sample in bytes; with the bound on documents it bounds what one task fits on.
LONGEST = 1 << 18


def sample(docs: DataFrame, labels: DataFrame, label: str, usable, per_class: int) -> DataFrame:
    """(rank, label, text) of at most ``per_class`` usable documents of each class.

    The lowest hashes of the ids are taken, so the sample is the same whatever the partitioning.  Rows
    with a null id or label are unusable; a document labelled twice counts once, with the larger label.
    At most 2 * per_class ids are shipped to the documents; of rows that share an id one text counts, and texts of more than
    LONGEST bytes are left out, so the sample is bounded in rows and bytes.
    """
    known = (labels.select("doc_id", F.col(label).cast("int").alias("label")).where("doc_id IS NOT NULL AND label IN (0, 1)")
             .where(usable(F.col("doc_id"))).groupBy("doc_id").agg(F.max("label").alias("label"))
             .withColumn("rank", F.xxhash64("doc_id")))
    chosen = None
    for value in (0, 1):
        part = known.where(F.col("label") == value).orderBy("rank", "doc_id").limit(per_class)
        chosen = part if chosen is None else chosen.unionByName(part)
    fits = docs.select("doc_id", "text").where(F.coalesce(F.octet_length("text"), F.lit(0)) <= LONGEST)
    return (fits.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "rank", "label")
            .agg(F.min(F.coalesce("text", F.lit(""))).alias("text")).select("rank", "label", "text"))


def fit_in_one_task(chosen: DataFrame, fit: Callable[[list[tuple[int, str]]], bytes]) -> bytes:
    """Run ``fit`` on an executor over the whole (bounded) sample, ordered by rank; returns its model."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [r for b in batches for r in zip(*(b.column(k).to_pylist() for k in ("rank", "label", "text")))]
        rows.sort(key=lambda r: (r[0], r[1], r[2] or ""))
        yield pa.RecordBatch.from_arrays([pa.array([fit([(r[1], r[2] or "") for r in rows])], pa.binary())], names=["model"])

    made = chosen.repartition(1).mapInArrow(run, "model binary").first()
    return fit([]) if made is None else made["model"]  # Spark drops the task of an empty sample
