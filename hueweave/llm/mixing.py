"""Mixing sources to target weights with hash-threshold histograms.

Every document has a fixed 52-bit hash.  Tokens (words) are summed by source and hash bucket, the
bucket in which a source's budget ends is found from these sums, and only that bucket is split into
finer buckets, twice, until single hashes remain.  The result is one threshold per source, so the mix
itself is a filter: no sort of documents, no shuffle of texts.  Thresholds are nested: a larger budget
keeps every document that a smaller one kept.

Defined cases: a null or empty text has size 0 and is taken MOST_REPEATS times at most, like any other; null sources form one source, last in order; a null
``doc_id`` hashes like the text ``null``; rows that share a ``doc_id`` share a hash and are taken or left
together; an empty table gives no rows; further columns of the input are left alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Workspace

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST_REPEATS = 2
HASH_BITS, LEVEL_BITS = 52, (12, 12)
SEED = "mix-1"


def doc_hash(doc_id: Column, seed: str = SEED) -> Column:
    text = F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long")


def source_key(source: Column) -> Column:
    """Join key without nulls; null sources sort last and stay apart from the source ''."""
    return F.when(source.isNull(), F.lit("~")).otherwise(F.concat(F.lit("="), source.cast("string")))


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS) -> DataFrame:
    """(src, source_size) -> (src, source_size, target) by water-filling.

    Sources in code-point order, null last, get the weights in turn.  They share SHARE times all sizes;
    whoever would exceed MOST_REPEATS times its own size is held there and the rest is shared again.
    With sources ordered by cap per weight, the held ones are a prefix, so one pass of sums finds them.
    Works on one row per source.
    """
    order = Window.orderBy((F.col("src") == "~").cast("int"), "src")
    turn = (F.row_number().over(order) - 1) % len(weights)
    weighed = sizes.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), (turn + 1).cast("int")).cast("long"))
    rise = Window.orderBy(F.col("source_size") * float(MOST_REPEATS) / F.col("w"), "src")
    every = Window.partitionBy(F.lit(0))
    filled = (weighed
              .withColumn("total", F.sum("source_size").over(every))
              .withColumn("below", F.coalesce(F.sum("source_size").over(rise.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
              .withColumn("w_left", F.sum("w").over(every) - F.coalesce(F.sum("w").over(rise.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
              .withColumn("twice_left", F.lit(int(2 * SHARE)) * F.col("total") - F.lit(2 * MOST_REPEATS) * F.col("below"))
              .withColumn("place", F.row_number().over(rise))
              .withColumn("fits", F.col("source_size") * float(MOST_REPEATS) / F.col("w") >= F.col("twice_left") / (F.lit(2.0) * F.col("w_left"))))
    first = F.min(F.when(F.col("fits"), F.struct("place", "twice_left", "w_left"))).over(every)
    return (filled.withColumn("cut", first)
            .select("src", "source_size",
                    F.when(F.col("place") < F.col("cut.place"), F.col("source_size") * float(MOST_REPEATS))
                    .otherwise(F.col("w") * F.col("cut.twice_left") / (F.lit(2.0) * F.col("cut.w_left"))).alias("target")))


def thresholds(space: Workspace, sized: DataFrame, weights=WEIGHTS) -> DataFrame:
    """Per source: (src, source_size, target, whole, last_hash).

    A document is taken ``whole`` times, and once more if its hash is at most ``last_hash``.  A hash
    belongs to the extra part while the middle of its words lies within the budget, so that the taken
    words end at the nearest document boundary.
    """
    sizes = sized.groupBy("src").agg(F.sum("size").alias("source_size"))
    goal = (targets(sizes, weights)
            .withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long"))
            .withColumn("budget", F.col("target") - F.col("whole") * F.col("source_size")))
    # at each level: the words before the boundary bucket and the bucket's number (its hash prefix)
    goal = space.put(goal.withColumn("before", F.lit(0).cast("long")).withColumn("prefix", F.lit(0).cast("long")).coalesce(1), "goal0")
    bits = 0
    for level, more in enumerate(LEVEL_BITS, 1):
        bits += more
        inside = sized.withColumn("prefix", F.shiftright("hash", HASH_BITS - bits + more)).join(goal.select("src", "prefix"), ["src", "prefix"])
        sums = inside.groupBy("src", F.shiftright("hash", HASH_BITS - bits).alias("bucket")).agg(F.sum("size").alias("words"))
        upto = Window.partitionBy("src").orderBy("bucket")
        edge = (sums.join(goal.select("src", "before", "budget"), "src")
                .withColumn("ended", F.col("before") + F.sum("words").over(upto))
                .withColumn("began", F.col("ended") - F.col("words")))
        # the first bucket that ends beyond the budget; where none does, the last bucket
        found = edge.groupBy("src").agg(
            F.coalesce(F.min(F.when(F.col("ended") > F.col("budget"), F.struct("bucket", "began"))),
                       F.max(F.struct("bucket", "began"))).alias("b"))
        goal = space.put(goal.drop("before", "prefix").join(found, "src", "left")
                         .withColumn("before", F.coalesce("b.began", F.lit(0)).cast("long"))
                         .withColumn("prefix", F.coalesce("b.bucket", F.lit(0)).cast("long")).drop("b").coalesce(1), f"goal{level}")
    left = HASH_BITS - bits
    single = (sized.withColumn("prefix", F.shiftright("hash", left)).join(goal.select("src", "prefix"), ["src", "prefix"])
              .groupBy("src", "hash").agg(F.sum("size").alias("words")))
    upto = Window.partitionBy("src").orderBy("hash")
    last = (single.join(goal.select("src", "before", "budget"), "src")
            .withColumn("ended", F.col("before") + F.sum("words").over(upto))
            .where(F.col("ended") - F.col("words") / 2.0 <= F.col("budget"))
            .groupBy("src").agg(F.max("hash").alias("last")))
    return space.put(goal.join(last, "src", "left").select(
        "src", "source_size", "target", "whole",
        F.coalesce("last", F.shiftleft("prefix", left) - 1).alias("last_hash")).coalesce(1), "thresholds")  # one row per source


def _sized(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", source_key(F.col("source")).alias("src"), word_count(F.col("text")).alias("size"),
                       doc_hash(F.col("doc_id")).alias("hash"))


def _copies() -> Column:
    """How often a document is taken, MOST_REPEATS times at most: where a source is taken that often whole, documents
    without words would come once more, as they exceed no budget."""
    return F.least(F.col("whole") + (F.col("hash") <= F.col("last_hash")).cast("long"), F.lit(MOST_REPEATS).cast("long"))


def mix_plan(spark: SparkSession, docs: DataFrame, weights=WEIGHTS) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken (copies times size), copies."""
    space = Workspace(spark, "mixing")
    sized = space.put(_sized(docs), "sized")
    limits = thresholds(space, sized, weights)
    copies = _copies()
    return (sized.join(limits, "src").withColumn("copies", copies)
            .select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies"))


def mix(spark: SparkSession, docs: DataFrame, weights=WEIGHTS) -> DataFrame:
    """The mixed documents themselves, with the input's columns; a document taken twice is two rows."""
    space = Workspace(spark, "mixing")
    sized = space.put(_sized(docs), "sized")
    limits = thresholds(space, sized, weights).select("src", "whole", "last_hash")
    names = docs.columns
    inner = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"),
                        source_key(F.col("source")).alias("src"), doc_hash(F.col("doc_id")).alias("hash"))
    copies = _copies().cast("int")
    return (inner.join(limits, "src").where(copies > 0)
            .select("row", F.explode(F.array_repeat(F.lit(1), copies)).alias("copy")).select("row.*"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_plan(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source"))


#: The same mix by a full sort per source.
SQL = rf"""
WITH sized AS (
  SELECT doc_id, CASE WHEN source IS NULL THEN '~' ELSE '=' || source END AS src,
         coalesce(len(regexp_extract_all(text, '{WORD}')), 0)::BIGINT AS size,
         ('0x' || substr(md5('{SEED}:' || coalesce(doc_id::VARCHAR, 'null')), 1, 13))::BIGINT AS hash
  FROM documents),
sizes AS (SELECT src, sum(size)::BIGINT AS source_size FROM sized GROUP BY src),
weighed AS (SELECT *, CASE (row_number() OVER (ORDER BY src = '~', src) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM sizes),
filled AS (
  SELECT *, row_number() OVER rise AS place,
         3 * sum(source_size) OVER () - 4 * coalesce(sum(source_size) OVER (rise ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS twice_left,
         sum(w) OVER () - coalesce(sum(w) OVER (rise ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS w_left
  FROM weighed WINDOW rise AS (ORDER BY source_size * 2.0 / w, src)),
cut AS (SELECT place AS c_place, twice_left AS c_left, w_left AS c_w FROM filled
        WHERE source_size * 2.0::DOUBLE / w >= twice_left / (2.0::DOUBLE * w_left) ORDER BY place LIMIT 1),
goal AS (SELECT src, source_size, CASE WHEN place < c_place THEN source_size * 2.0::DOUBLE
                ELSE (w * c_left)::DOUBLE / (2.0::DOUBLE * c_w) END AS target FROM filled, cut),
groups AS (SELECT src, hash, sum(size) AS words, sum(sum(size)) OVER (PARTITION BY src ORDER BY hash) AS ended FROM sized GROUP BY src, hash),
plan AS (
  SELECT g.src, g.hash, goal.source_size, goal.target,
         CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS whole, ended, words
  FROM groups g JOIN goal USING (src))
SELECT s.doc_id, s.size, p.source_size, p.target,
       (s.size * (p.whole + (p.ended - p.words / 2.0 <= p.target - p.whole * p.source_size)::INT))::BIGINT AS taken,
       least(p.whole + (p.ended - p.words / 2.0 <= p.target - p.whole * p.source_size)::INT, {MOST_REPEATS})::BIGINT AS copies
FROM sized s JOIN plan p ON s.src = p.src AND s.hash = p.hash
"""
