"""Quality: logistic regression on hashed word n-grams, trained by follow-the-regularised-leader updates.

Tokens are runs of letters and digits (case kept) and runs of one punctuation sign; features are hashed
unigrams and bigrams.  A feature that a document has counts once, over the number of all its n-grams: however often
a text repeats its words, they add no evidence, while the text grows.  Training passes a bounded
sample of labelled rows one document at a time with per-coordinate FTRL-proximal updates, whose L1 part
leaves most weights at exactly zero.  A score is the sparse dot product of weights and features over the
whole text.

Defined cases: null and empty texts have no features and score the intercept; rows with a null ``doc_id``
are scored and count as the text '' for the held-out rule; repeated rows are scored alike; an empty table
gives no rows; with no usable labels at all every score is 0.5.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit
from .labelled import crc_split, fit_in_one_task, sample
from .scratch import bound_arrow_batches

#: The fit's bounded sample: so many labelled documents of each class at most.
PER_CLASS = 4000
BITS = 20
PASSES = 8
#: FTRL-proximal: learning rate, its smoothing, L1 and L2.
ALPHA, BETA, L1, L2 = 0.5, 1.0, 0.5, 0.1
#: Distinct features count SCALE over the number of the document's n-grams.
SCALE = 200.0
THRESHOLD = 0.3
HELD_OUT_PARTS, HELD_OUT = 5, 0


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, feature) of every distinct unigram and bigram in order of documents, and every document's number of n-grams."""
    hashes, first, _, _ = textkit.shape_tokens(data, offsets)
    size = len(offsets) - 1
    doc = np.repeat(np.arange(size), np.diff(first))
    within = doc[1:] == doc[:-1]
    docs = np.concatenate([doc, doc[:-1][within]])
    every = np.concatenate([hashes, textkit.fold(hashes, 2)[within]]) >> np.uint64(64 - BITS)
    distinct = np.unique(docs << BITS | every.astype(np.int64))
    return distinct >> BITS, distinct & ((1 << BITS) - 1), np.bincount(docs, minlength=size)


def fit(rows: list[tuple[int, str]]) -> bytes:
    texts = pa.array([r[1] for r in rows], pa.large_string())
    labels = [r[0] for r in rows]
    seen: list[tuple[np.ndarray, np.ndarray]] = []
    for _, off, data in textkit.slices(texts):
        doc, feature, grams = features(data, off)
        for ids, n in zip(np.split(feature, np.searchsorted(doc, np.arange(1, len(off) - 1))), grams):
            seen.append((ids.astype(np.int32), np.full(len(ids), SCALE / max(1, n), np.float32)))
    z, n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)
    last = 1 << BITS  # the intercept's place

    def weights(at):
        out = -(z[at] - np.sign(z[at]) * L1) / ((BETA + np.sqrt(n[at])) / ALPHA + L2)
        out[np.abs(z[at]) <= L1] = 0
        return out

    for _ in range(PASSES):
        for y, (ids, x) in zip(labels, seen):
            at, value = np.append(ids, last), np.append(x, np.float32(1))
            w = weights(at)
            p = 1 / (1 + np.exp(-np.clip(float(w @ value), -60, 60)))
            g = (p - y) * value
            s = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / ALPHA
            z[at] += g - s * w
            n[at] += g * g
    w = weights(np.arange(last + 1))
    kept = np.flatnonzero(w[:last])
    return pickle.dumps((kept.astype(np.int32), w[kept].astype(np.float32), float(w[last])))


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> bytes:
    """Model from labelled rows outside the held-out fifth."""
    usable = lambda i: crc_split(i, HELD_OUT_PARTS) != HELD_OUT
    return fit_in_one_task(sample(docs, labels, "quality", usable, per_class), fit)


def score(spark: SparkSession, docs: DataFrame, model: bytes) -> DataFrame:
    """(doc_id, score) of every row."""
    bound_arrow_batches(spark)
    shared = spark.sparkContext.broadcast(model)  # bounded by the hash space

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, weight, bias = pickle.loads(shared.value)
        table = np.zeros(1 << BITS, np.float32)
        table[kept] = weight
        for batch in batches:
            total = np.full(batch.num_rows, bias)
            for start, off, data in textkit.slices(batch.column(1)):
                doc, feature, grams = features(data, off)
                total[start: start + len(grams)] += SCALE * np.bincount(doc, table[feature], len(grams)) / np.maximum(grams, 1)
            score = 1 / (1 + np.exp(-np.clip(total, -60, 60)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score)], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, score double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    scored = score(spark, docs, train(docs, labels))
    return scored.select("doc_id", (crc_split(F.col("doc_id"), HELD_OUT_PARTS) == HELD_OUT).alias("held_out"), "score",
                         (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
