"""Embedding near-dedup by Euclidean p-stable hashing.

Vectors are normalised; table t buckets a vector by K quantised Gaussian projections
``floor((a . x + b) / WIDTH)``.  K grows with the logarithm of the number of vectors, so that buckets stay
small, and the number of tables follows from K so that a pair exactly at the threshold shares a bucket
with probability 1 - MISS (nearer pairs with more).

Equal vectors are one class.  Every bucket first offers its smallest member against the others (a star); a pair is compared
by cosine in double precision once, in however many tables it meets.  Only buckets of three or more members
that are not in one component then are compared all against all, in blocks; a block pair returns only a spanning
forest of its links, so a bucket costs rows in proportion to its members.  Components of all links are then compared
all against all, again in blocks, to count every vector's links, whichever bucket they fell in.

Defined cases: null vectors, zero vectors and vectors with null or non-finite components link with nothing
and stay alone; so do rows with a null ``vec_id``, whose component is null; vectors of different lengths
never link; repeated rows are vectors of their own and link with one another; an empty table gives no
rows; further columns are left out.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit
from .blocks import block_pairs, map_groups
from .components import components
from .scratch import Workspace

THRESHOLD = 0.95
WIDTH, MISS, EXTRA = 2.0, 1e-4, 4
BLOCK = 1000
SEED = 20240101


def collision(distance: float, width: float = WIDTH) -> float:
    """Probability that one quantised Gaussian projection is equal for two points."""
    r = width / distance
    upper = 0.5 * math.erfc(r / math.sqrt(2))
    return 1 - 2 * upper - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def plan(n: int) -> tuple[int, int]:
    """(projections a table, tables) for n vectors."""
    near, far = collision(math.sqrt(2 - 2 * THRESHOLD)), collision(math.sqrt(2))
    k = max(4, math.ceil(math.log(max(n, 2)) / -math.log(far)) + EXTRA)
    return k, math.ceil(math.log(MISS) / math.log1p(-near ** k))


def unit_rows(lists) -> np.ndarray:
    """Equally long lists as unit vectors in double precision, one per row."""
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.combine_chunks()
    flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(lists), -1)
    flat = flat / np.abs(flat).max(axis=1, keepdims=True)
    return flat / np.sqrt((flat * flat).sum(axis=1, keepdims=True))


def _hasher(k: int, tables: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drawn: dict[int, tuple] = {}
        for batch in batches:
            ids, vectors = batch.column(0).to_numpy(), batch.column(1)
            sizes = np.diff(vectors.offsets.to_numpy())
            for dim in np.unique(sizes):
                at = np.flatnonzero(sizes == dim)
                if dim not in drawn:
                    random = np.random.default_rng([SEED, int(dim)])
                    drawn[dim] = random.standard_normal((int(dim), k * tables)), random.uniform(0, WIDTH, k * tables)
                a, b = drawn[dim]
                for part in np.array_split(at, max(1, len(at) // 256)):
                    unit = unit_rows(vectors.take(pa.array(part)))
                    cell = np.floor((unit @ a + b) / WIDTH).astype(np.int64).view(np.uint64).reshape(len(part), tables, k)
                    key = np.broadcast_to(textkit.mix(np.arange(tables, dtype=np.uint64) + np.uint64(int(dim) << 20)), (len(part), tables)).copy()
                    for i in range(k):
                        key = key * np.uint64(0x9E3779B97F4A7C15) + cell[:, :, i]
                    key = textkit.mix(key)
                    yield pa.RecordBatch.from_arrays([pa.array(key.reshape(-1).view(np.int64)), pa.array(np.repeat(ids[part], tables))], names=["bucket", "id"])
    return run


def _linked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs (a, b, va, vb) of equally long vectors that link."""
    for batch in batches:
        if not batch.num_rows:
            continue
        x, y = (batch.column(c) for c in ("va", "vb"))
        sizes = np.diff(x.offsets.to_numpy())
        for dim in np.unique(sizes):
            at = np.flatnonzero(sizes == dim)
            near = np.einsum("ij,ij->i", unit_rows(x.take(pa.array(at))), unit_rows(y.take(pa.array(at)))) >= THRESHOLD
            yield batch.select(["a", "b"]).take(pa.array(at[near]))


def _near(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rows of side 0, rows of the other side, whether they link) of a block pair."""
    side = table.column("side").to_numpy()
    unit = unit_rows(table.column("vector"))
    left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    if not len(right):
        right = left
    return left, right, unit[left] @ unit[right].T >= THRESHOLD


def _forest(table: pa.Table) -> pa.Table | None:
    """Spanning forest of the links of a block pair: at most one link per row."""
    if table.num_rows < 2 or table.column("side").to_numpy().min() == 1:
        return None
    left, right, link = _near(table)
    ids, size = table.column("id").to_numpy(), table.num_rows
    if not link.any():
        return None
    near = np.zeros((size, size), bool)
    near[np.ix_(left, right)] = link
    near |= near.T
    free, a, b = np.ones(size, bool), [], []
    for start in range(size):
        if not free[start]:
            continue
        free[start], queue = False, [start]
        while queue:
            found = np.flatnonzero(near[queue.pop()] & free)
            free[found] = False
            queue += found.tolist()
            a += [ids[start]] * len(found)
            b += ids[found].tolist()
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())}) if a else None


def _count(table: pa.Table) -> pa.Table | None:
    """Vectors linked to each row by a block pair, copies counted; a row's own class included."""
    left, right, link = _near(table)
    ids, weight = table.column("id").to_numpy(), table.column("n").to_numpy()
    if (table.column("side").to_numpy() == 0).all():
        return pa.table({"id": pa.array(ids[left]), "links": pa.array(link @ weight[right])})
    return pa.table({"id": pa.array(np.concatenate([ids[left], ids[right]])),
                     "links": pa.array(np.concatenate([link @ weight[right], link.T @ weight[left]]))})


def near_duplicates(spark: SparkSession, vectors: DataFrame) -> DataFrame:
    """vectors(vec_id, embedding) -> vec_id, n_links, component_id, kept."""
    space = Workspace(spark, "embeddings")
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vector"))
    finite = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    usable = F.col("vec_id").isNotNull() & F.coalesce(finite & F.exists("vector", lambda x: x != 0), F.lit(False))
    marked = rows.withColumn("usable", usable).withColumn("h1", F.xxhash64(F.lit(1), "vector")).withColumn("h2", F.xxhash64(F.lit(2), "vector"))
    classes = space.put(marked.where("usable").groupBy("h1", "h2").agg(
        F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("n"), F.first("vector").alias("vector")), "classes")
    k, tables = plan(classes.count())
    hashed = space.put(classes.select("id", "vector").mapInArrow(_hasher(k, tables), "bucket bigint, id bigint"), "hashed")
    heads = hashed.groupBy("bucket").agg(F.min("id").alias("a"), F.count(F.lit(1)).alias("m")).where("m > 1")
    members = space.put(hashed.join(heads, "bucket").select("bucket", "m", "a", "id"), "members")
    space.drop("hashed")
    stars = members.where("a <> id").select("a", F.col("id").alias("b")).distinct()
    vector = lambda end: classes.select(F.col("id").alias(end), F.col("vector").alias(f"v{end}"))
    star_links = space.put(stars.join(vector("b"), "b").join(vector("a"), "a").where(F.size("va") == F.size("vb"))
                           .select("a", "b", "va", "vb").mapInArrow(_linked, "a bigint, b bigint"), "star_links")
    first = space.put(components(space, star_links, "first"), "first_joined").withColumnRenamed("node", "id")
    # buckets in which pairs without the head are still open
    component = F.coalesce("component", "id").alias("component")
    open_buckets = (members.where("m > 2").join(first, "id", "left").select("bucket", component).groupBy("bucket")
                    .agg(F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 <> c1").select("bucket"))
    dealt = block_pairs(members.join(open_buckets, "bucket").select("bucket", "m", "id"), F.col("m"), BLOCK, F.xxhash64("id"))
    spread = dealt.join(classes.select("id", "vector"), "id")
    more = map_groups(spread.select("bucket", "lo", "hi", "side", "id", "vector"), ["bucket", "lo", "hi"], _forest, "a bigint, b bigint")
    joined = space.put(components(space, star_links.unionByName(more), "links"), "joined")
    space.drop("members", "star_links", "first_joined")

    sizes = joined.groupBy("component").agg(F.count(F.lit(1)).alias("m"))
    placed = joined.join(sizes, "component").select("component", "m", F.col("node").alias("id"))
    spread = block_pairs(placed, F.col("m"), BLOCK, F.xxhash64("id")).join(classes.select("id", "n", "vector"), "id")
    counted = map_groups(spread.select("component", "lo", "hi", "side", "id", "n", "vector"), ["component", "lo", "hi"], _count, "id bigint, links bigint")
    counts = counted.groupBy("id").agg(F.sum("links").alias("links"))
    of_class = space.put(classes.select("h1", "h2", "id", "n").join(joined.withColumnRenamed("node", "id"), "id", "left").join(counts, "id", "left")
                         .select("h1", "h2", (F.coalesce("links", "n") - 1).alias("links"), F.coalesce("component", "id").alias("component")), "of_class")
    space.drop("classes", "joined")
    return (marked.select("vec_id", "usable", F.when(F.col("usable"), F.col("h1")).alias("h1"), F.when(F.col("usable"), F.col("h2")).alias("h2"))
            .join(of_class, ["h1", "h2"], "left")
            .select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "vec_id").alias("component_id"))
            .withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True))))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark, spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
