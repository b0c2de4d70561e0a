"""Toxicity: a linear classifier on character n-grams whose features carry naive Bayes log-count ratios.

A document's features are the distinct hashed n-grams (of code points, in lower case, white space as one
boundary sign) of its whole text.  On a bounded sample of labelled rows the features with the strongest
class association are kept, each is scaled by its log-count ratio between the classes, and a logistic
regression is fitted on the scaled features.  Scoring is a table lookup per character in numpy; the
model is a bounded list of (feature, weight).

Defined cases: null and empty texts have no features and score the model's intercept; rows with a null
``doc_id`` are scored and count as the text '' for the held-out rule; repeated rows are scored alike; an
empty table gives no rows; with no usable label of one of the classes every score is 0.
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
GRAMS = (4, 5, 6)
BITS = 20
FEATURES = 5000
LEAST_DOCS = 4
THRESHOLD = 0.7
HELD_OUT_PARTS, HELD_OUT = 3, 1
_MULT, _STEP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0x100000001B3)


def gram_hits(data: np.ndarray, offsets: np.ndarray, wanted: np.ndarray | None):
    """(document, feature) of every n-gram, or of those whose feature is ``wanted``; repeats kept."""
    points, off = textkit.code_points(data, offsets)
    shifted = off + np.arange(len(off))
    # a boundary sign before each document and after the last; neighbours share one
    points = np.insert(points, off, 32).astype(np.uint64)
    state, docs, feats = points.copy(), [], []
    for n in range(2, max(GRAMS) + 1):
        if len(points) < n:
            break
        state = state[: len(points) - n + 1] * _STEP + points[n - 1:]
        if n not in GRAMS:
            continue
        feature = ((state * _MULT + np.uint64(n)) * _MULT >> np.uint64(64 - BITS)).astype(np.int64)
        at = np.arange(len(feature)) if wanted is None else np.flatnonzero(wanted[feature])
        doc = np.searchsorted(shifted, at, side="right") - 1
        inside = (doc < len(off) - 1)
        inside[inside] = at[inside] + n - 1 <= shifted[doc[inside] + 1]
        docs.append(doc[inside])
        feats.append(feature[at[inside]])
    if not docs:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(docs), np.concatenate(feats)


def _distinct(doc: np.ndarray, feature: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    both = np.unique(doc << BITS | feature)
    return both >> BITS, both & ((1 << BITS) - 1)


def fit(rows: list[tuple[int, str]]) -> bytes:
    labels = np.array([r[0] for r in rows], np.int64)
    texts = pa.array([r[1] for r in rows], pa.large_string())
    n = np.array([(labels == 0).sum(), (labels == 1).sum()], np.float64)
    if not n.all():
        return pickle.dumps((np.zeros(0, np.int64), np.zeros(0, np.float32), -50.0))
    seen = np.zeros((2, 1 << BITS), np.int32)
    for start, off, data in textkit.slices(texts, 1 << 18):
        doc, feature = _distinct(*gram_hits(data, off, None))
        for c in (0, 1):
            seen[c] += np.bincount(feature[labels[start + doc] == c], minlength=1 << BITS).astype(np.int32)
    a, b = seen[1].astype(np.float64), seen[0].astype(np.float64)
    ratio = np.log((a + 1) / (n[1] + 2)) - np.log((b + 1) / (n[0] + 2))
    p, q, both = a / n[1], b / n[0], (a + b) / n.sum()
    strength = np.where(a + b >= LEAST_DOCS, (p - q) ** 2 / np.maximum(both * (1 - both), 1e-9), 0)
    kept = np.sort(np.argsort(-strength, kind="stable")[:FEATURES])
    kept = kept[strength[kept] > 0]
    wanted = np.zeros(1 << BITS, bool)
    wanted[kept] = True
    place = np.zeros(1 << BITS, np.int64)
    place[kept] = np.arange(len(kept))
    rows_at, cols_at = [], []
    for start, off, data in textkit.slices(texts, 1 << 18):
        doc, feature = _distinct(*gram_hits(data, off, wanted))
        rows_at.append(doc + start)
        cols_at.append(place[feature])
    rows_at, cols_at = np.concatenate(rows_at), np.concatenate(cols_at)
    x = ratio[kept][cols_at]
    weight, bias = _logistic(rows_at, cols_at, x, labels, len(kept))
    return pickle.dumps((kept, (weight * ratio[kept]).astype(np.float32), float(bias)))


def _logistic(r, c, x, y, width, penalty: float = 1e-5, rounds: int = 400):
    """Logistic regression on sparse rows by accelerated gradient steps (step size from a norm bound)."""
    n = len(y)
    sq = np.bincount(r, x * x, n).max(initial=0) + 1.0
    step = 1.0 / (0.25 * sq + penalty)
    w, b = np.zeros(width), 0.0
    pw, pb, t = w, b, 1.0
    for _ in range(rounds):
        z = np.bincount(r, x * pw[c], n) + pb
        g = (1 / (1 + np.exp(-np.clip(z, -60, 60))) - y) / n
        nw = pw - step * n * (np.bincount(c, g[r] * x, width) + penalty * pw) / np.sqrt(n)
        nb = pb - step * n * g.sum() / np.sqrt(n)
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        pw, pb = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return w, b


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> bytes:
    """Model from labelled rows outside the held-out third."""
    usable = lambda i: crc_split(i, HELD_OUT_PARTS) != HELD_OUT
    return fit_in_one_task(sample(docs, labels, "toxic", usable, per_class), fit)


def scorer(model: bytes, text_at: int, name: str = "score"):
    """mapInArrow function that adds the score of the texts in column ``text_at``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, weight, bias = pickle.loads(model)
        table = np.zeros(1 << BITS, np.float32)
        table[kept] = weight
        wanted = table != 0
        for batch in batches:
            total = np.full(batch.num_rows, bias)
            for start, off, data in textkit.slices(batch.column(text_at)):
                doc, feature = _distinct(*gram_hits(data, off, wanted))
                total[start: start + len(off) - 1] += np.bincount(doc, table[feature], len(off) - 1)
            score = 1 / (1 + np.exp(-np.clip(total, -60, 60)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score)], names=[*batch.schema.names, name])
    return run


def score(spark: SparkSession, docs: DataFrame, model: bytes) -> DataFrame:
    """(doc_id, score) of every row."""
    bound_arrow_batches(spark)
    run = scorer(model, 1)

    def narrow(batches):
        for out in run(batches):
            yield out.select(["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(narrow, "doc_id bigint, score double")


def clean(spark: SparkSession, docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Rows of ``docs``, all columns, whose score stays below the threshold."""
    bound_arrow_batches(spark)
    model = train(docs, labels)
    run, schema = scorer(model, docs.columns.index("text"), "_toxicity"), docs.schema

    def keep(batches):
        for out in run(batches):
            out = out.filter(pa.array(np.asarray(out.column(out.num_columns - 1)) < threshold))
            yield pa.RecordBatch.from_arrays(out.columns[:-1], names=out.schema.names[:-1])

    return docs.mapInArrow(keep, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    scored = score(spark, docs, train(docs, labels))
    return scored.select("doc_id", (crc_split(F.col("doc_id"), HELD_OUT_PARTS) == HELD_OUT).alias("held_out"), "score",
                         (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
