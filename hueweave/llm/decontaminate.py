"""Benchmark decontamination with SimHash over item-sized windows.

Texts are words (runs of ASCII letters and digits and of non-ASCII signs, in lower case) and five-word
shingles.  For every benchmark item the windows of its own length are searched in every whole document:

1. Only windows that share a shingle with an item of their length can be similar to one; all of these are fingerprinted.
2. The window's 256-bit SimHash (shingles weighted by their counts) is looked up in a multi-index: four blocks of 64
   bits, each matching within 16 bits.  By the pigeonhole principle no item within RADIUS = 67 bits is missed, while
   a block matches an unrelated item with a probability of 4e-5.  Sets at the threshold differ by 39 bits on average,
   with a standard deviation of 6.
3. Candidates are verified by the exact weighted similarity: sum of the smaller over sum of the larger
   shingle counts.

A block has too many neighbours within 16 bits to look them up one by one, so the index compares the blocks of the items
of a window's length in one pass of words and bit counts.
Benchmark items are processed in blocks of at most ITEMS, one pass over the documents each, so what is
shipped to the tasks is bounded.

Defined cases: null, empty and wordless documents and items match nothing; items of under five words are
one shingle; a document shorter than an item is one window of its own length; rows with a null ``doc_id``
are reported with a null id; repeated rows are reported each; an empty table gives no rows; further columns
are left out (``clean`` keeps them).
"""

from __future__ import annotations

import pickle
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit
from .scratch import bound_arrow_batches

SIMILAR = 0.8
WIDTH = textkit.SHINGLE_WORDS
BLOCKS, BLOCK_BITS, BLOCK_RADIUS = 4, 64, 16
RADIUS = BLOCKS * (BLOCK_RADIUS + 1) - 1
#: Windows that are fingerprinted, and (window, item) pairs that are compared, at a time.
WINDOWS, PAIRS = 2048, 1 << 20
ITEMS = 4096


def plain_words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first word of each document) of runs of letters, digits and non-ASCII bytes."""
    data = textkit.lower_ascii(data)
    inside = ((data >= 48) & (data <= 57)) | ((data >= 97) & (data <= 122)) | (data >= 128)
    starts, ends = textkit._runs(inside, None, offsets)
    return textkit.run_hashes(data, starts, ends), np.searchsorted(starts, offsets)


_SALTS = textkit.mix(np.arange(1, BLOCKS + 1, dtype=np.uint64))


def signs(hashes: np.ndarray) -> np.ndarray:
    """256 signs, 1 or -1, of each shingle hash."""
    words = np.stack([textkit.mix(hashes ^ salt) for salt in _SALTS], axis=1)
    bits = np.unpackbits(words.view(np.uint8).reshape(len(hashes), BLOCKS * BLOCK_BITS // 8), axis=1)
    return bits.astype(np.int8) * np.int8(2) - np.int8(1)


def _packed(sums: np.ndarray) -> np.ndarray:
    return np.packbits(sums >= 0, axis=1).view(np.uint64)


def fingerprint(hashes: np.ndarray) -> np.ndarray:
    """SimHash of a shingle sequence as BLOCKS words; a zero sum counts as a set bit."""
    return _packed(_total(hashes)[None, :])[0]


def _total(hashes: np.ndarray) -> np.ndarray:
    out = np.zeros(BLOCKS * BLOCK_BITS, np.int64)
    for k in range(0, len(hashes), WINDOWS):
        out += signs(hashes[k: k + WINDOWS]).sum(axis=0, dtype=np.int64)
    return out


def window_fingerprints(shingles: np.ndarray, starts: np.ndarray, span: int) -> np.ndarray:
    """Fingerprints of the windows shingles[s: s + span] at ascending ``starts``: neighbours slide from one to the next."""
    out = np.zeros((len(starts), BLOCKS), np.uint64)
    begin = 0
    while begin < len(starts):
        # a run of starts that lie close together, so that sliding costs less than summing anew
        end = min(len(starts), begin + WINDOWS)
        gaps = np.flatnonzero(np.diff(starts[begin:end]) > span)
        end = begin + int(gaps[0]) + 1 if len(gaps) else end
        end = begin + max(1, int(np.searchsorted(starts[begin:end], starts[begin] + WINDOWS)))
        first, steps = int(starts[begin]), int(starts[end - 1] - starts[begin])
        sums = np.empty((steps + 1, BLOCKS * BLOCK_BITS), np.int64)
        sums[0] = _total(shingles[first: first + span])
        if steps:
            sums[1:] = signs(shingles[first + span: first + span + steps])
            sums[1:] -= signs(shingles[first: first + steps])
            np.cumsum(sums, axis=0, out=sums)
        out[begin:end] = _packed(sums[starts[begin:end] - first])
        begin = end
    return out


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    x, y = Counter(a.tolist()), Counter(b.tolist())
    shared = sum((x & y).values())
    return shared / (len(a) + len(b) - shared)


class Index:
    """Benchmark items by length, with their shingles and the blocks of their fingerprints."""

    def __init__(self, items: list[tuple[int, str]]):
        self.ids, self.sets, lengths = [], [], []
        for item, text in items:
            data = np.frombuffer((text or "").encode("utf-8", "replace"), np.uint8)
            hashes, first = plain_words(data, np.array([0, len(data)]))
            if len(hashes):
                self.ids.append(item)
                self.sets.append(textkit.shingles(hashes, first)[0])
                lengths.append(len(hashes))
        self.lengths = np.array(lengths, np.int64)
        self.prints = np.array([fingerprint(s) for s in self.sets], np.uint64).reshape(len(self.sets), BLOCKS)
        self.of_length = {int(n): np.flatnonzero(self.lengths == n) for n in np.unique(self.lengths)}
        sizes = np.array([len(s) for s in self.sets], np.int64)
        every, owner = (np.concatenate(self.sets), np.repeat(self.lengths, sizes)) if len(self.sets) else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        order = np.lexsort((owner, every))
        pairs = np.ones(len(every), bool)
        every, owner = every[order], owner[order]
        pairs[1:] = (every[1:] != every[:-1]) | (owner[1:] != owner[:-1])
        self.shingle, self.owner = every[pairs], owner[pairs]

    def seeds(self, hashes: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(item length, positions whose shingle occurs in an item of that length)."""
        low = np.searchsorted(self.shingle, hashes)
        high = np.searchsorted(self.shingle, hashes, side="right")
        count = high - low
        at = np.repeat(np.arange(len(hashes)), count)
        which = np.repeat(low - np.cumsum(count) + count, count) + np.arange(count.sum())
        length = self.owner[which]
        for n in np.unique(length):
            yield int(n), at[length == n]

    def block_matches(self, prints: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(window, item) pairs of which a block is within BLOCK_RADIUS, among items of length n."""
        items = self.of_length.get(n, np.zeros(0, np.int64))
        found: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64),) * 2]
        step = max(1, PAIRS // max(1, len(items)))
        for k in range(0, len(prints), step):
            near = np.zeros((len(prints[k: k + step]), len(items)), bool)
            for b in range(BLOCKS):
                near |= np.bitwise_count(prints[k: k + step, b, None] ^ self.prints[items, b][None, :]) <= BLOCK_RADIUS
            window, item = np.nonzero(near)
            found.append((window + k, items[item]))
        return tuple(np.concatenate(x) for x in zip(*found))

    def candidates(self, prints: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(window, item) pairs within RADIUS among items of length n."""
        window, item = self.block_matches(prints, n)
        keep = np.bitwise_count(prints[window] ^ self.prints[item]).sum(axis=1, dtype=np.int64) <= RADIUS
        return window[keep], item[keep]

    def search(self, shingles: np.ndarray, n_words: int) -> dict[int, tuple[float, int, int]]:
        """Matches of one document: item row -> (similarity, first word, words of the window)."""
        best: dict[int, tuple[float, int, int]] = {}
        for n, at in self.seeds(shingles):
            size = min(n, n_words)
            span = max(1, size - WIDTH + 1)
            if n < WIDTH:
                # an item of one short shingle: equal hashes are equal word sequences
                starts = np.unique(at)
            else:
                # every window with a shingle in common: the ranges that end at these positions, joined
                hits = np.unique(at)
                low, high = np.maximum(hits - span + 1, 0), np.minimum(hits, len(shingles) - span)
                low[1:] = np.maximum(low[1:], high[:-1] + 1)
                count = np.maximum(high - low + 1, 0)
                starts = np.arange(count.sum()) + np.repeat(low - np.cumsum(count) + count, count)
            if not len(starts):
                continue
            prints = window_fingerprints(shingles, starts, span)
            for w, i in zip(*self.candidates(prints, n)):
                s = int(starts[w])
                alike = similarity(shingles[s: s + span], self.sets[i])
                if alike >= SIMILAR and (int(i) not in best or (alike, -s) > (best[int(i)][0], -best[int(i)][1])):
                    best[int(i)] = (alike, s, size)
        return best


def _matches(index: Index, column) -> Iterator[tuple[int, dict]]:
    """(row, matches) of every document with matches."""
    if not index.ids:
        return
    table = np.zeros(1 << 22, bool)
    table[(index.shingle >> np.uint64(42)).astype(np.int64)] = True
    short = sorted({int(n) for n in index.lengths if n < WIDTH})
    for start, off, data in textkit.slices(column):
        hashes, first = plain_words(data, off)
        whole = textkit.fold(hashes, WIDTH)
        hits = np.flatnonzero(table[(whole >> np.uint64(42)).astype(np.int64)])
        rows = set(np.unique(np.searchsorted(first, hits, side="right") - 1).tolist())
        rows |= {d for d in range(len(off) - 1) if first[d + 1] - first[d] < WIDTH}
        for d in sorted(rows) if not short else range(len(off) - 1):
            a, b = first[d], first[d + 1]
            if b == a:
                continue
            found = index.search(textkit.shingles(hashes[a:b], np.array([0, b - a]))[0], int(b - a))
            for n in short:
                if b - a > n or b - a >= WIDTH:
                    runs = textkit.fold(hashes[a:b], n)
                    for i in np.flatnonzero(index.lengths == n):
                        at = np.flatnonzero(runs == index.sets[i][0])
                        if len(at):
                            found[int(i)] = (1.0, int(at[0]), n)
            if found:
                yield start + d, found


def _passes(benchmark: DataFrame) -> Iterator[bytes]:
    """The benchmark's indexes, one for at most about ITEMS items."""
    items = benchmark.select("item_id", F.col("text").cast("string").alias("text")).where("text IS NOT NULL")
    blocks = max(1, -(-items.count() // ITEMS))
    for b in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        yield pickle.dumps([(r["item_id"], r["text"]) for r in part.orderBy("item_id", "text").collect()])


def _finder(items: bytes) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(pickle.loads(items))
        for batch in batches:
            ids = batch.column(0)
            rows = [(ids[r].as_py(), index.ids[i], *m) for r, found in _matches(index, batch.column(1)) for i, m in sorted(found.items())]
            if rows:
                cols = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64()))],
                                                 names=["doc_id", "item_id", "similarity", "first_word", "n_words"])
    return run


def matches(spark: SparkSession, docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row per document and item it contains: doc_id, item_id, similarity, first_word, n_words (best window)."""
    bound_arrow_batches(spark)
    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for items in _passes(benchmark):
        part = narrow.mapInArrow(_finder(items), "doc_id bigint, item_id bigint, similarity double, first_word bigint, n_words bigint")
        out = part if out is None else out.unionByName(part)
    return out


def clean(spark: SparkSession, docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Rows of ``docs``, all columns, that contain no benchmark item."""
    bound_arrow_batches(spark)
    text_at = docs.columns.index("text")
    for items in _passes(benchmark):
        def run(batches, items=items):
            index = Index(pickle.loads(items))
            for batch in batches:
                keep = np.ones(batch.num_rows, bool)
                keep[[r for r, _ in _matches(index, batch.column(text_at))]] = False
                yield batch.filter(pa.array(keep))
        docs = docs.mapInArrow(run, docs.schema)
    return docs


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matches(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
