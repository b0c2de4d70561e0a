"""Graphs of the given tables.  Builders return canonical edges (u, v), u < v; the directed ones arcs (i, j).

Mixed graphs number their vertices ``key * 4 + kind``: 0 customer, 1 supplier, 2 part, 3 nation.
``SQL`` has every builder as a DuckDB statement over the same tables.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.edges import arcs, canonicalise

LINE_CHARS, LINE_DOCS = 20, (2, 50)
NEAR = 0.3
VECTOR_BLOCK = 2048
GROUP = ("lo", "hi", "dim")


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def together(rows: DataFrame, group: list[str], item: str, once: bool = True, small: bool = False) -> DataFrame:
    """Edges between items that share a group: a self-join of distinct (group, item) rows.

    ``small`` groups move once, to the join's own partitions, and are made distinct there; large ones are made distinct first and left to AQE's
    skew join.  Without ``once`` an edge comes from every group that has it, which saves its shuffle where the user drops repeats."""
    d = rows.select(*group, F.col(item).alias("u")).where(F.col("u").isNotNull())
    d = (d.repartition(*group) if small else d).distinct()
    pairs = d.join(d.withColumnRenamed("u", "v"), group).where("u < v").select("u", "v")
    return pairs.distinct() if once else pairs


def part_copurchase(spark: SparkSession, d: str, once: bool = True) -> DataFrame:
    return together(_t(spark, d, "lineitem"), ["l_orderkey"], "l_partkey", once, True)


def supplier_cosupply(spark: SparkSession, d: str, once: bool = True) -> DataFrame:
    return together(_t(spark, d, "lineitem"), ["l_orderkey"], "l_suppkey", once, True)


def _trades(spark: SparkSession, d: str) -> DataFrame:
    line = _t(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey")
    orders = _t(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return line.join(orders, "l_orderkey").select(
        (F.col("o_custkey") * 4).alias("c"), (F.col("l_suppkey") * 4 + 1).alias("s"), (F.col("l_partkey") * 4 + 2).alias("p"))


def trade_tripartite(spark: SparkSession, d: str, once: bool = True) -> DataFrame:
    sides = F.array(F.struct(F.col("c").alias("a"), F.col("s").alias("b")), F.struct(F.col("s").alias("a"), F.col("p").alias("b")),
                    F.struct(F.col("p").alias("a"), F.col("c").alias("b")))
    trades = _trades(spark, d)
    return canonicalise((trades.distinct() if once else trades).select(F.explode(sides).alias("x")).select("x.a", "x.b"), once)


def trade_local(spark: SparkSession, d: str, once: bool = True) -> DataFrame:
    trade = _trades(spark, d).select(F.col("c").alias("a"), F.col("s").alias("b"))
    trade = trade.distinct() if once else trade
    cust = _t(spark, d, "customer").select((F.col("c_custkey") * 4).alias("a"), (F.col("c_nationkey").cast("long") * 4 + 3).alias("b"))
    supp = _t(spark, d, "supplier").select((F.col("s_suppkey") * 4 + 1).alias("a"), (F.col("s_nationkey").cast("long") * 4 + 3).alias("b"))
    return canonicalise(trade.unionByName(cust).unionByName(supp), once)


def customer_month(spark: SparkSession, d: str) -> DataFrame:
    line = _t(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    orders = _t(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderdate")
    month = (F.year("o_orderdate") * 12 + F.month("o_orderdate")).alias("month")
    return together(line.join(orders, "l_orderkey").select("l_partkey", month, "o_custkey"), ["l_partkey", "month"], "o_custkey")


def event_next(spark: SparkSession, d: str) -> DataFrame:
    """Arcs from the user of an event to the user of the next one in time.

    Events follow one another inside their hour; the last of an hour is followed by the first of the next hour
    that has any.  So no window holds the whole table.
    """
    e = _t(spark, d, "events").select("ts", "event_id", "user_id").withColumn("hour", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600))
    order = Window.partitionBy("hour").orderBy("ts", "event_id")
    inside = e.withColumn("next", F.lead("user_id").over(order)).withColumn("last", F.lead("event_id").over(order).isNull())
    firsts = e.groupBy("hour").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("f"))
    links = firsts.withColumn("then", F.lead("f.user_id").over(Window.orderBy("hour"))).select("hour", "then")
    nxt = F.when(F.col("last"), F.col("then")).otherwise(F.col("next"))
    return arcs(inside.join(links, "hour").select(F.col("user_id").alias("i"), nxt.alias("j")))


def _lines(spark: SparkSession, d: str) -> DataFrame:
    """Distinct (doc_id, line): digests of the lines of at least LINE_CHARS signs."""
    lines = _t(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= LINE_CHARS)
    return lines.select("doc_id", F.md5(F.col("line").cast("binary")).alias("line")).distinct()


def doc_line_all(spark: SparkSession, d: str) -> DataFrame:
    """Documents with an identical line of at least LINE_CHARS signs, however many documents have it."""
    return together(_lines(spark, d), ["line"], "doc_id")


def doc_line(spark: SparkSession, d: str) -> DataFrame:
    """The part of ``doc_line_all`` that comes from lines of 2 to 50 documents: a cut graph without the hot lines."""
    keyed = _lines(spark, d)
    shared = keyed.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(*LINE_DOCS)).select("line")
    return together(keyed.join(shared, "line"), ["line"], "doc_id")


def _links(spark: SparkSession, d: str) -> DataFrame:
    """(page_id, href): link targets of the pages, repeated or not."""
    return _t(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


def page_link(spark: SparkSession, d: str) -> DataFrame:
    """Pages with the same link target."""
    return together(_links(spark, d), ["href"], "page_id")


def _unit(lists: pa.Array) -> np.ndarray:
    """Equally long lists as vectors of length 1 in double precision; zero vectors stay zero."""
    x = lists.flatten().to_numpy(zero_copy_only=False).reshape(len(lists), -1)
    return x / np.maximum(np.sqrt((x * x).sum(axis=1, keepdims=True)), np.finfo(float).tiny)


def _near_pairs(t: float):
    """Kernel over rows sorted by block pair and length: the pairs of a block pair whose vectors have a cosine >= t."""

    def pairs(table: pa.Table) -> pa.RecordBatch:
        ids, x = table.column("vec_id").to_numpy(), _unit(table.column("x").combine_chunks())
        low, high = (table.column("own").to_numpy() == table.column(c)[0].as_py() for c in ("lo", "hi"))
        left, right = np.flatnonzero(low), np.flatnonzero(high)
        a, b = np.nonzero(x[left] @ x[right].T >= t)
        a, b = ids[left[a]], ids[right[b]]
        once = a < b if (low & high).any() else np.ones(len(a), bool)
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)[once]), pa.array(np.maximum(a, b)[once])], names=["u", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        now = None
        for batch in batches:
            keys = np.stack([batch.column(c).to_numpy() for c in GROUP], axis=1)
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), len(keys)]
            for a, b in zip(cuts, cuts[1:]):
                if b > a:
                    if held and tuple(keys[a]) != now:
                        yield pairs(pa.Table.from_batches(held))
                        held = []
                    now = tuple(keys[a])
                    held.append(batch.slice(a, b - a))
        if held:
            yield pairs(pa.Table.from_batches(held))

    return run


def embedding_near(spark: SparkSession, d: str, t: float = NEAR) -> DataFrame:
    """Vectors with cosine >= t: every pair of blocks of about VECTOR_BLOCK vectors meets in one matrix product.

    So low a threshold prunes nothing: all pairs are compared, n / VECTOR_BLOCK copies of a vector are sent.
    """
    v = _t(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    v = v.where("x IS NOT NULL AND size(x) > 0 AND vec_id IS NOT NULL")
    blocks = max(1, -(-v.count() // VECTOR_BLOCK))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks))
    meets = F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda o: F.struct(F.least(o, F.col("own")).cast("long").alias("lo"), F.greatest(o, F.col("own")).cast("long").alias("hi")))
    dealt = v.select(F.col("vec_id").cast("long").alias("vec_id"), own.cast("long").alias("own"), "x").withColumn("p", F.explode(meets)).select("p.lo", "p.hi", F.size("x").cast("long").alias("dim"), "vec_id", "own", "x")
    return dealt.repartition("lo", "hi").sortWithinPartitions(*GROUP).mapInArrow(_near_pairs(t), "u long, v long")


def nation_trade(spark: SparkSession, d: str) -> DataFrame:
    """Raw arcs (i, j), loops included: nation of the customer to nation of the supplier of each order line."""
    line = _t(spark, d, "lineitem").select("l_orderkey", "l_suppkey").distinct()
    orders = _t(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    cust = _t(spark, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("i"))
    supp = _t(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("j"))
    return line.join(orders, "l_orderkey").join(cust, "c_custkey").join(supp, "l_suppkey").select("i", "j").distinct()


def customer_supplier(spark: SparkSession, d: str, once: bool = True) -> DataFrame:
    return canonicalise(_trades(spark, d).select("c", "s"), once)


#: Builders that can leave repeated edges in, for operators that drop them (``packed``).
REPEATING = {"part_copurchase", "supplier_cosupply", "trade_tripartite", "trade_local", "customer_supplier"}

#: Graphs whose vertices fall into n parts, by their id modulo d, without edges inside a part: (d, n).
PARTS = {"trade_tripartite": (4, 3)}

#: Graphs of items that share groups, some of them large: rows, group and item, for operators that make no pairs (``twins``).
GROUPED: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str, str]] = {"doc_line_all": (_lines, "line", "doc_id"), "page_link": (_links, "href", "page_id")}

#: Graphs of items that share small groups: the same, for operators that make pairs where they are packed (``packed``).
SMALL_GROUPED: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str, str]] = {"part_copurchase": (lambda s, d: _t(s, d, "lineitem"), "l_orderkey", "l_partkey")}

BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "part_copurchase": part_copurchase, "supplier_cosupply": supplier_cosupply, "trade_tripartite": trade_tripartite, "trade_local": trade_local,
    "customer_month": customer_month, "event_next": event_next, "doc_line": doc_line, "doc_line_all": doc_line_all, "page_link": page_link, "embedding_near": embedding_near,
    "nation_trade": nation_trade, "customer_supplier": customer_supplier,
}

_TRADES = "(SELECT DISTINCT o_custkey * 4 AS c, l_suppkey * 4 + 1 AS s, l_partkey * 4 + 2 AS p FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"


def _share(rows: str, group: str) -> str:
    return f"SELECT DISTINCT a.x AS u, b.x AS v FROM ({rows}) a JOIN ({rows}) b USING ({group}) WHERE a.x < b.x"


SQL: dict[str, str] = {
    "part_copurchase": _share("SELECT DISTINCT l_orderkey, l_partkey AS x FROM lineitem", "l_orderkey"),
    "supplier_cosupply": _share("SELECT DISTINCT l_orderkey, l_suppkey AS x FROM lineitem", "l_orderkey"),
    "trade_tripartite": f"SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM (SELECT c AS a, s AS b FROM {_TRADES} UNION ALL SELECT s, p FROM {_TRADES} UNION ALL SELECT p, c FROM {_TRADES})",
    "trade_local": f"""SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM (SELECT c AS a, s AS b FROM {_TRADES}
        UNION ALL SELECT c_custkey * 4, c_nationkey::BIGINT * 4 + 3 FROM customer UNION ALL SELECT s_suppkey * 4 + 1, s_nationkey::BIGINT * 4 + 3 FROM supplier)""",
    "customer_month": _share("SELECT DISTINCT l_partkey, year(o_orderdate) * 12 + month(o_orderdate) AS month, o_custkey AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "l_partkey, month"),
    "event_next": "SELECT DISTINCT user_id AS i, n AS j FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS n FROM events) WHERE n <> user_id",
    "doc_line": _share(f"""SELECT doc_id AS x, line FROM (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= {LINE_CHARS}
        QUALIFY count(*) OVER (PARTITION BY line) BETWEEN {LINE_DOCS[0]} AND {LINE_DOCS[1]}""", "line"),
    "doc_line_all": _share(f"""SELECT doc_id AS x, line FROM (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents)
        WHERE length(line) >= {LINE_CHARS}""", "line"),
    "page_link": _share("SELECT DISTINCT page_id AS x, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages", "href"),
    "embedding_near": f"SELECT a.vec_id AS u, b.vec_id AS v FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= {NEAR}",
    "nation_trade": """SELECT DISTINCT c_nationkey::BIGINT AS i, s_nationkey::BIGINT AS j FROM lineitem JOIN orders ON l_orderkey = o_orderkey
        JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey""",
    "customer_supplier": f"SELECT DISTINCT least(c, s) AS u, greatest(c, s) AS v FROM {_TRADES}",
}
DIRECTED = {"event_next", "nation_trade"}
