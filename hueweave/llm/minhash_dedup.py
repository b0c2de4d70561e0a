"""MinHash near-dedup with SetSketch registers.

A text is the set of its five-word shingles (64-bit hashes).  Its sketch has M registers; register i holds
the integer part of ``1 - log_B`` of the smallest of the set's exponential variates, cut to 16 bits:
exponentially spaced, mergeable by maximum, equal in two sketches with about the probability of the sets'
Jaccard similarity.

1. Texts with equal sets form a class; only one sketch per class goes on.
2. Register bands bucket the classes.  Each bucket first offers only its smallest member against the others
   (a star); a bucket of any size costs one row per member.
3. Candidates pass the exact size bound and a joint maximum-likelihood estimate from the two sketches and the
   known set sizes, several standard errors below the threshold; then the full sets are compared.
4. Buckets whose members are not yet in one component are compared in blocks, all against all: first by
   sketch, which marks the members that may still link to another component, then the marked ones by full
   sets.  Both steps return at most one row per member, so nothing of a bucket is skipped and no list of
   pairs is made.

Links are 100 * intersection >= percent * union, confirmed on the full sets.  A pair at 80 % shares no band with
probability 2e-6, one at 85 % with 1e-8.

Defined cases: null, empty and blank texts have no shingles and link with nothing; texts of under five
words are one shingle; a null ``doc_id`` keeps its row, with a null component, and links with nothing; rows
that share a ``doc_id`` are one node of the graph, so texts of one id are in one component; an empty table gives no rows; further columns are left
out (``unique`` keeps them).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit
from .blocks import block_pairs, map_groups
from .components import components
from .scratch import Workspace

#: SetSketch: registers, base, rate, largest register value.
M, BASE, RATE, TOP = 100, 1.001, 20.0, 65_535
BANDS, BAND_REGISTERS = 25, 4
#: Links are 100 * intersection >= percent * union; the default, and the value of the registered query.
PERCENT, QUERY_PERCENT = 80, 85
#: How far below the threshold an estimate may lie (standard error at the threshold: 0.036 to 0.04).
MARGIN = 0.16
#: A block holds about so many classes and shingles at most.
BLOCK, BLOCK_SHINGLES = 1000, 1_000_000
BAND_KEYS = 32

_SEEDS = textkit.mix(np.arange(1, 2 * M + 1, dtype=np.uint64))
_FACTOR, _SHIFT = _SEEDS[:M] | np.uint64(1), _SEEDS[M:]


def sketches(all_shingles: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Registers, one row per set; sets are consecutive runs of hashes that begin at ``starts``."""
    lows = np.empty((len(starts), M), np.float64)
    for i in range(M):
        lows[:, i] = np.minimum.reduceat(all_shingles * _FACTOR[i] + _SHIFT[i], starts)
    uniform = (lows + 0.5) / 2.0 ** 64
    variate = -np.log1p(-np.minimum(uniform, 1 - 1e-16)) / RATE
    return np.clip(np.floor(1 - np.log(variate) / np.log(BASE)), 0, TOP).astype("<u2")


def estimate(more: np.ndarray, less: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Maximum-likelihood Jaccard similarity of set pairs, from the counts of registers in which the first
    sketch is larger and smaller, and the set sizes."""
    grid = np.linspace(0, 1, 201)
    u, v = (a / (a + b))[:, None], (b / (a + b))[:, None]
    j = grid[None, :] * np.minimum(u / v, v / u)
    p = lambda x: -np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / np.log(BASE)
    up, down = p(u - v * j), p(v - u * j)
    with np.errstate(divide="ignore", invalid="ignore"):
        part = lambda n, q: np.where(n > 0, n * np.log(np.maximum(q, 1e-300)), 0)
        fit = part(more[:, None], up) + part(less[:, None], down) + part((M - more - less)[:, None], 1 - up - down)
    return np.take_along_axis(j, fit.argmax(1)[:, None], 1)[:, 0]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def document_sets(column):
    """Yield (first row, shingles of each document in text order, repeats kept) per slice of whole texts."""
    for start, off, data in textkit.slices(column):
        hashes, first, _, _ = textkit.words(data, off)
        yield start, textkit.shingles(hashes, first)


def _sketch_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = batch.num_rows
        size, high, low = np.zeros(n, np.int64), np.zeros(n, np.uint64), np.zeros(n, np.uint64)
        registers: list = [None] * n
        for start, sets in document_sets(batch.column(1)):
            full = [k for k, s in enumerate(sets) if len(s)]
            for k in full:
                distinct = np.unique(sets[k])
                size[start + k] = len(distinct)
                high[start + k], low[start + k] = np.frombuffer(hashlib.blake2b(distinct.tobytes(), digest_size=16).digest(), np.uint64)
            if full:
                lengths = np.array([len(sets[k]) for k in full])
                for k, row in zip(full, sketches(np.concatenate([sets[k] for k in full]), np.concatenate([[0], np.cumsum(lengths)[:-1]]))):
                    registers[start + k] = row.tobytes()
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size), _signed(high), _signed(low), pa.array(registers, pa.binary())],
                                         names=["doc_id", "n_shingles", "d1", "d2", "registers"])


def sketch_table(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(
        _sketch_rows, "doc_id bigint, n_shingles bigint, d1 bigint, d2 bigint, registers binary")


def _counts(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (x > y).sum(-1), (x < y).sum(-1)


def _likely(percent: int):
    """Pairs (a, b, na, nb, ra, rb) whose estimate reaches the threshold less the margin."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), "<u2").reshape(-1, M) for c in ("ra", "rb"))
                na, nb = (batch.column(c).to_numpy().astype(np.float64) for c in ("na", "nb"))
                good = estimate(*_counts(x, y), na, nb) >= percent / 100 - MARGIN
                yield batch.select(["a", "b"]).filter(pa.array(good))
    return run


def _sized_alike(a: str, b: str, percent: int):
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def _blocks(table: pa.Table, percent: int):
    """Sides and columns of a block pair, and per left row the rows it may still link to.

    A pair counts in the first band that its sketches share, and only between different components."""
    side = table.column("side").to_numpy()
    ids, comp, n = (table.column(c).to_numpy() for c in ("id", "component", "n"))
    regs = np.frombuffer(b"".join(table.column("registers").to_pylist()), "<u2").reshape(-1, M)
    band = int(table.column("key")[0].as_py()) & (BAND_KEYS - 1)
    left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    main = None
    if not len(right):
        # within one block only rows outside its largest component need partners
        values, counts = np.unique(comp, return_counts=True)
        main = values[counts.argmax()]
        left, right = np.flatnonzero(comp != main), np.arange(len(ids))

    def partners(i: int) -> np.ndarray:
        b = n[right]
        ok = (comp[right] != comp[i]) & (np.minimum(n[i], b) * 100 >= np.maximum(n[i], b) * percent)
        if main is not None:
            ok &= (comp[right] == main) | (right > i)
        cand = right[ok]
        equal = regs[cand] == regs[i]
        cand = cand[(equal.reshape(len(cand), BANDS, BAND_REGISTERS).all(2).argmax(1) == band) & (equal.sum(1) >= M * (percent / 100 - 2 * MARGIN))]
        if not len(cand):
            return cand
        x = np.broadcast_to(regs[i], (len(cand), M))
        return cand[estimate(*_counts(x, regs[cand]), np.full(len(cand), float(n[i])), n[cand].astype(float)) >= percent / 100 - MARGIN]

    return side, ids, comp, left, partners


def _mark(table: pa.Table, percent: int) -> pa.Table | None:
    """Rows of a block pair that may link to another component."""
    if table.num_rows < 2:
        return None
    side, _, _, left, partners = _blocks(table, percent)
    marked = np.zeros(table.num_rows, bool)
    for i in left:
        found = partners(i)
        marked[found] = True
        marked[i] |= bool(len(found))
    return table.select(["key", "lo", "hi", "side", "id"]).filter(pa.array(marked)) if marked.any() else None


def _link(table: pa.Table, percent: int) -> pa.Table | None:
    """Links between components of a block pair, confirmed on full sets; a spanning forest of them."""
    if table.num_rows < 2:
        return None
    _, ids, comp, left, partners = _blocks(table, percent)
    members = table.column("members").combine_chunks()
    off, flat = members.offsets.to_numpy(), members.values.to_numpy()
    sets = [flat[a:b] for a, b in zip(off[:-1], off[1:])]
    root: dict[int, int] = {}

    def find(c: int) -> int:
        while root.get(c, c) != c:
            c = root[c]
        return c

    out_a, out_b = [], []
    for i in left:
        cand = np.array([j for j in partners(i) if find(int(comp[j])) != find(int(comp[i]))], np.int64)
        if not len(cand):
            continue
        own, every = sets[i], np.concatenate([sets[j] for j in cand])
        size = np.array([len(sets[j]) for j in cand])
        inside = own[np.minimum(np.searchsorted(own, every), len(own) - 1)] == every
        shared = np.add.reduceat(inside, np.cumsum(size) - size, dtype=np.int64)
        for j in cand[100 * shared >= percent * (len(own) + size - shared)]:
            x, y = find(int(comp[i])), find(int(comp[j]))
            if x != y:
                root[max(x, y)] = min(x, y)
                out_a.append(ids[i])
                out_b.append(ids[j])
    return pa.table({"a": pa.array(out_a, pa.int64()), "b": pa.array(out_b, pa.int64())}) if out_a else None


def _set_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start, sets in document_sets(batch.column(1)):
            sets = [np.sort(np.unique(s).view(np.int64)) for s in sets]
            ends = np.concatenate([[0], np.cumsum([len(s) for s in sets])])
            flat = np.concatenate(sets) if sets else np.zeros(0, np.int64)
            lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(start, len(sets)), lists], names=["id", "members"])


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(id, members) of the documents in ``wanted(id)``, from their whole texts."""
    return docs.join(wanted.select(F.col("id").alias("doc_id")).distinct(), "doc_id").select("doc_id", "text").mapInArrow(
        _set_rows, "id bigint, members array<bigint>")


def verify(space: Workspace, docs: DataFrame, pairs: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets reach the threshold.  Only texts of candidates are read into sets."""
    sets = space.put(full_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("id"))), "sets")
    left = sets.select(F.col("id").alias("a"), F.col("members").alias("x"))
    right = sets.select(F.col("id").alias("b"), F.col("members").alias("y"))
    shared = F.size(F.array_intersect("x", "y"))
    return space.put(pairs.join(left, "a").join(right, "b").withColumn("i", shared)
                     .where(F.lit(100) * F.col("i") >= F.lit(percent) * (F.size("x") + F.size("y") - F.col("i")))
                     .select("a", "b").distinct(), "links")


def _bands(classes: DataFrame) -> DataFrame:
    """(key, id): the bucket of every class in every band; the low bits of a key are the band's number."""
    keys = F.array(*[F.xxhash64(F.lit(k), F.substring("registers", 2 * BAND_REGISTERS * k + 1, 2 * BAND_REGISTERS)).bitwiseAND(F.lit(-BAND_KEYS)).bitwiseOR(F.lit(k))
                     for k in range(BANDS)])
    return classes.select(F.explode(keys).alias("key"), "id")


def _same_id(space: Workspace, rows: DataFrame, classes: DataFrame) -> DataFrame:
    """(a, b): a repeated ``doc_id`` and the class of each of its texts, which are one node."""
    texts = rows.where("n_shingles > 0 AND doc_id IS NOT NULL").select("doc_id", "d1", "d2")
    repeated = space.put(texts.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("doc_id"), "repeated_ids")
    return (texts.join(repeated, "doc_id").join(classes.select("d1", "d2", "id"), ["d1", "d2"])
            .select(F.col("doc_id").alias("a"), F.col("id").alias("b")).where("a <> b").distinct())


def near_duplicates(spark: SparkSession, docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    space = Workspace(spark, "minhash")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = space.put(sketch_table(docs), "sketches")
    classes = space.put(rows.where("n_shingles > 0 AND doc_id IS NOT NULL").groupBy("d1", "d2")
                        .agg(F.min("doc_id").alias("id"), F.first("n_shingles").alias("n"), F.first("registers").alias("registers")), "classes")
    banded = _bands(classes)
    heads = banded.groupBy("key").agg(F.min("id").alias("a"), F.count(F.lit(1)).alias("m")).where("m > 1")
    buckets = space.put(banded.join(heads, "key").select("key", "id", "a"), "buckets")
    stars = buckets.where("a <> id").select("a", F.col("id").alias("b")).distinct()
    one = classes.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("registers").alias("ra"))
    two = classes.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("registers").alias("rb"))
    likely = space.put(stars.join(two, "b").join(one, "a").where(_sized_alike("na", "nb", percent))
                       .select("a", "b", "na", "nb", "ra", "rb").mapInArrow(_likely(percent), "a bigint, b bigint").distinct(), "likely")
    links = space.put(verify(space, docs, likely, percent).unionByName(_same_id(space, rows, classes)), "links_and_ids")
    first = space.put(components(space, links, "first"), "joined").withColumnRenamed("node", "id")

    # buckets that still hold several components: all against all, in blocks
    component = F.coalesce("component", "id").alias("component")
    sketched = classes.join(first, "id", "left").select("id", "n", "registers", component)
    placed = buckets.select("key", "id").join(sketched.select("id", "n", "component"), "id")
    split = (placed.groupBy("key").agg(F.min("component").alias("c0"), F.max("component").alias("c1"), F.count(F.lit(1)).alias("m"), F.sum("n").alias("weight"))
             .where("c0 <> c1").select("key", F.greatest("m", F.col("weight") / F.lit(BLOCK_SHINGLES // BLOCK)).alias("m")))
    dealt = block_pairs(buckets.select("key", "id").join(split, "key"), F.col("m"), BLOCK, F.xxhash64("id")).drop("m")
    pair = ["key", "lo", "hi"]
    marked = space.put(map_groups(dealt.join(sketched, "id"), pair, partial(_mark, percent=percent), "key bigint, lo int, hi int, side int, id bigint"), "marked")
    compared = marked.join(sketched, "id").join(full_sets(docs, marked), "id")
    more = space.put(map_groups(compared, pair, partial(_link, percent=percent), "a bigint, b bigint").distinct(), "more")
    joined = components(space, links.unionByName(more), "all")

    of_class = space.put(classes.select("d1", "d2", "id").join(joined.withColumnRenamed("node", "id"), "id", "left")
                         .select("d1", "d2", F.coalesce("component", "id").alias("component")), "of_class")
    space.drop("classes", "sets", "likely", "joined", "buckets", "marked")
    component = F.when(F.col("n_shingles") > 0, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id"))
    return (rows.select("doc_id", "n_shingles", "d1", "d2").join(of_class, ["d1", "d2"], "left")
            .select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), component).alias("component_id"))
            .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))))


def unique(spark: SparkSession, docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Rows of ``docs``, all columns, that are their component's document."""
    gone = Workspace(spark, "minhash-gone")
    dropped = gone.put(near_duplicates(spark, docs, percent).where("NOT kept").select(F.col("doc_id").alias("_gone")).distinct(), "ids")
    return docs.join(dropped, docs["doc_id"].cast("long") == dropped["_gone"], "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"), QUERY_PERCENT)
