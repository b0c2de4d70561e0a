"""Token ids as ORC: integer run-length encoding, row indexes and Bloom filters on document ids.

Texts are range-partitioned by ``doc_id`` and sorted, each task encodes its range with a byte-level BPE
of the ``tokenizers`` library and Spark's ORC writer makes the files: ids as ``list<int>`` (run-length
encoding, version 2), a row index every ``ROW_STRIDE`` rows, and Bloom filters on ``doc_id``, so that a
lookup by id skips files, stripes and row groups, and a scan splits by stripe.

Byte-level BPE never merges across the pieces of the vocabulary's own splitting pattern, so a piece has
the same ids wherever it stands: each worker keeps a bounded table from piece (its 64-bit hash) to ids, and
the library encodes every new piece once.  A document that holds the string of an added token (``<|endoftext|>``) is
encoded by the library whole, so that such strings have the ids that the library gives them.  Two of a worker's
million pieces have equal hashes with a probability of 1e-7.

Defined cases: a null text counts as empty, and an empty text has only the end id; rows are in ascending
``doc_id``, nulls first, rows of one ``doc_id`` by a hash of their text; an empty table writes no rows;
further columns of the input are left out.
"""

from __future__ import annotations

import zlib
from itertools import chain
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import textkit
from .scratch import Workspace

TOKENIZER_FILE = "byte_bpe_50k.json"
END_ID = 2
ROW_STRIDE = 1000
STRIPE_BYTES = 16 << 20
#: Pieces that a worker remembers, beyond which it starts anew, and the size of its table.
CACHE_PIECES = 1_200_000
SLOT_BITS = 21
SLICE_BYTES = 1 << 19
STORED = "part int, doc_id bigint, start_in_part bigint, n_tokens bigint, ids array<int>"


def tokenizer_path(name: str = TOKENIZER_FILE) -> str:
    from hueweave import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: Code points with Unicode's White_Space property.
WHITE_SPACE = (9, 10, 11, 12, 13, 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: Endings that the splitting pattern takes together with an apostrophe.
CONTRACTIONS = ("s", "t", "re", "ve", "m", "ll", "d")
_OTHER, _LETTER, _NUMBER, _SPACE = 0, 1, 2, 3
_coders: dict[str, "PieceEncoder"] = {}  # one per worker process


def _kinds() -> np.ndarray:
    """Kind of every code point: letter, number, white space or other."""
    from unicodedata import category

    first = "".join(category(chr(i))[0] for i in range(0x110000))
    kinds = np.zeros(0x110000, np.uint8)
    letters = np.frombuffer(first.encode(), np.uint8)
    kinds[letters == ord("L")] = _LETTER
    kinds[letters == ord("N")] = _NUMBER
    kinds[list(WHITE_SPACE)] = _SPACE
    return kinds


def split_pieces(points: np.ndarray, kinds: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Starts of the pieces into which the vocabulary's pattern splits documents of code points.

    Pieces are runs of one kind; a single blank before a run of another kind belongs to that run, other
    white space before it stands alone, and an apostrophe takes the ending of a contraction.
    """
    n = len(points)
    kind = kinds[points]
    start = np.zeros(n + 1, bool)
    start[1:n] = kind[1:] != kind[:-1]
    start[offsets] = True
    start[n] = True
    bound = np.zeros(n + 1, bool)
    bound[offsets] = True
    runs = np.flatnonzero(start)
    # last sign of each white-space run that a document continues after
    ends = runs[1:][(kind[runs[:-1]] == _SPACE) & ~bound[runs[1:]]]
    blank = ends[points[ends - 1] == 32]
    start[ends - 1] = True
    start[blank] = False
    # contractions
    for at in np.flatnonzero((points[:-1] == 39) & start[:n - 1] & start[1:n] & ~bound[1:n] & (kind[1:] == _LETTER)) if n > 1 else ():
        end = int(offsets[np.searchsorted(offsets, at, side="right")])
        rest = "".join(map(chr, points[at + 1: min(at + 3, end)]))
        for ending in CONTRACTIONS:
            if rest.startswith(ending):
                start[at + 1], start[at + 1 + len(ending)] = False, True
                break
    return np.flatnonzero(start)


class PieceEncoder:
    """Whole texts to ids.  Pieces are found and hashed in numpy; the library encodes each new piece once."""

    def __init__(self, path: str, cache: int = CACHE_PIECES):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = sorted(t.content for t in self.tokenizer.get_added_tokens_decoder().values())
        self.kinds, self.cache = _kinds(), cache
        self._forget()

    def _forget(self) -> None:
        self.slot_key, self.slot_at = np.zeros(1 << SLOT_BITS, np.uint64), np.zeros(1 << SLOT_BITS, np.int32)
        self.pool, self.used, self.pieces = np.zeros(1 << 16, np.uint32), 0, 0
        self.begin, self.size = np.zeros(1 << 14, np.int32), np.zeros(1 << 14, np.int32)

    def _learn(self, pieces: list[str]) -> np.ndarray:
        """Numbers of new pieces, whose ids the library makes."""
        first = self.pieces
        for k in range(0, len(pieces), 4096):
            coded = [e.ids for e in self.tokenizer.encode_batch_fast(pieces[k: k + 4096], add_special_tokens=False)]
            sizes = np.fromiter(map(len, coded), np.int64, len(coded))
            flat = np.fromiter(chain.from_iterable(coded), np.uint32, int(sizes.sum()))
            n, m = self.pieces, len(coded)
            if n + m > len(self.begin):
                self.begin, self.size = (np.concatenate([x, np.zeros(n + m, np.int32)]) for x in (self.begin, self.size))
            if self.used + len(flat) > len(self.pool):
                self.pool = np.concatenate([self.pool, np.zeros(self.used + len(flat), np.uint32)])
            self.begin[n: n + m] = self.used + np.cumsum(sizes) - sizes
            self.size[n: n + m] = sizes
            self.pool[self.used: self.used + len(flat)] = flat
            self.used += len(flat)
            self.pieces += m
        return np.arange(first, self.pieces, dtype=np.int32)

    def _numbers(self, keys: np.ndarray, text: str, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The number of every piece, from a table in which each key has two places."""
        mask = np.uint64((1 << SLOT_BITS) - 1)
        one, two = keys & mask, (keys >> np.uint64(SLOT_BITS)) & mask
        number = np.where(self.slot_key[one] == keys, self.slot_at[one], self.slot_at[two])
        unknown = np.flatnonzero((self.slot_key[one] != keys) & (self.slot_key[two] != keys))
        if len(unknown):
            fresh, first, place = np.unique(keys[unknown], return_index=True, return_inverse=True)
            at = unknown[first]
            made = self._learn([text[a:b] for a, b in zip(starts[at].tolist(), ends[at].tolist())])
            number[unknown] = made[place]
            spare = self.slot_key[fresh & mask] != 0
            slot = np.where(spare, (fresh >> np.uint64(SLOT_BITS)) & mask, fresh & mask)
            self.slot_at[slot], self.slot_key[slot] = made, fresh
        return number

    def encode(self, data: np.ndarray, offsets: np.ndarray, end_id: int = END_ID) -> tuple[np.ndarray, np.ndarray]:
        """UTF-8 documents -> (ids of all, each with the end id; number of ids of each)."""
        raw = data.tobytes()
        if not any(t.encode() in raw for t in self.added):
            return self._by_pieces(data, offsets, end_id)
        ids, counts = [], []
        for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()):
            if any(t.encode() in raw[a:b] for t in self.added):
                coded = self.tokenizer.encode(raw[a:b].decode("utf-8", "replace"), add_special_tokens=False).ids
                ids.append(np.array([*coded, end_id], np.uint32))
                counts.append(len(coded) + 1)
            else:
                part, n = self._by_pieces(data[a:b], np.array([0, b - a]), end_id)
                ids.append(part)
                counts.append(int(n[0]))
        return np.concatenate(ids), np.array(counts, np.int64)

    def _by_pieces(self, data: np.ndarray, offsets: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        text = data.tobytes().decode("utf-8", "replace")
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        heads = np.zeros(len(data) + 1, np.int64)
        np.cumsum((data & 0xC0) != 0x80, out=heads[1:])
        off = np.minimum(heads[offsets], len(points))
        starts = split_pieces(points, self.kinds, off)[:-1] if len(points) else np.zeros(0, np.int64)
        ends = np.append(starts[1:], len(points)) if len(starts) else starts
        keys = textkit.run_hashes(points, starts, ends) | np.uint64(1)
        if self.pieces > self.cache:
            self._forget()
        index = self._numbers(keys, text, starts, ends)
        size, begin = self.size[index].astype(np.int64), self.begin[index].astype(np.int64)
        total = np.concatenate([[0], np.cumsum(size)])
        upto = total[np.searchsorted(starts, off)]
        counts = np.diff(upto) + 1
        at = np.arange(total[-1]) + np.repeat(begin - total[:-1], size)
        out = np.full(int(total[-1]) + len(counts), end_id, np.uint32)
        room = np.ones(len(out), bool)
        room[np.cumsum(counts) - 1] = False
        out[room] = self.pool[at]
        return out, counts


def coder(path: str) -> PieceEncoder:
    """The worker's encoder, kept from task to task."""
    if path not in _coders:
        _coders[path] = PieceEncoder(path)
    return _coders[path]


def _encoder(path: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, running = TaskContext.get().partitionId(), 0
        for batch in batches:
            for row, off, data in textkit.slices(batch.column(1), SLICE_BYTES):
                ids, sizes = coder(path).encode(data, off, end_id)
                ends = np.cumsum(sizes)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(ids.view(np.int32)))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(sizes), part, np.int32)), batch.column(0).slice(row, len(sizes)),
                     pa.array(running + ends - sizes), pa.array(sizes), lists],
                    names=["part", "doc_id", "start_in_part", "n_tokens", "ids"])
                running += int(ends[-1])
    return run


def write_tokens(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = END_ID) -> None:
    """Encode ``docs(doc_id, text)`` and write the ORC files, ids ascending over all files."""
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"),
                        F.xxhash64("text").alias("tie"))
    placed = keyed.repartitionByRange("doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "text")
    (placed.mapInArrow(_encoder(tokenizer or tokenizer_path(), end_id), STORED)
     .write.mode("overwrite")
     .option("compression", "zstd")
     .option("orc.stripe.size", str(STRIPE_BYTES))
     .option("orc.row.index.stride", str(ROW_STRIDE))
     .option("orc.bloom.filter.columns", "doc_id")
     .option("orc.bloom.filter.fpp", "0.01")
     .orc(path))


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids): positions over all files are the parts' sums, one row per file."""
    stored = spark.read.schema(STORED).orc(path)
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = (stored.groupBy("part").agg(F.sum("n_tokens").alias("of_part"))
               .select("part", F.coalesce(F.sum("of_part").over(before), F.lit(0)).alias("offset")))
    return stored.join(offsets, "part").select(
        "doc_id", (F.col("offset") + F.col("start_in_part")).alias("start"), "n_tokens", "ids")


def lookup(spark: SparkSession, path: str, doc_ids: list[int]) -> DataFrame:
    """Documents by id; the filter reaches the files' statistics and Bloom filters."""
    return spark.read.schema(STORED).orc(path).where(F.col("doc_id").isin(doc_ids)).select("doc_id", "n_tokens", "ids")


def _checksums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        lists = batch.column("ids")
        off = lists.offsets.to_numpy()
        flat = memoryview(np.ascontiguousarray(lists.values.to_numpy(zero_copy_only=False), "<u4")).cast("B")
        crc = [zlib.crc32(flat[4 * a: 4 * b]) for a, b in zip(off[:-1].tolist(), off[1:].tolist())]
        yield pa.RecordBatch.from_arrays(
            [batch.column("part"), batch.column("doc_id"), batch.column("start_in_part"), batch.column("n_tokens"), pa.array(crc, pa.int64())],
            names=["part", "doc_id", "start_in_part", "n_tokens", "ids_crc32"])


def token_table(spark: SparkSession, docs: DataFrame, path: str | None = None) -> DataFrame:
    """Write the files and return what they hold: doc_id, start, n_tokens, ids_crc32."""
    space = Workspace(spark, "tokens")
    path = path or space.path("ids.orc")
    write_tokens(docs, path)
    stored = spark.read.schema(STORED).orc(path)
    sums = stored.mapInArrow(_checksums, "part int, doc_id bigint, start_in_part bigint, n_tokens bigint, ids_crc32 bigint")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = space.put(stored.groupBy("part").agg(F.sum("n_tokens").alias("of_part"))
                        .select("part", F.coalesce(F.sum("of_part").over(before), F.lit(0)).alias("offset")), "offsets")
    return sums.join(offsets, "part").select(
        "doc_id", (F.col("offset") + F.col("start_in_part")).alias("start"), "n_tokens", "ids_crc32")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_table(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))
