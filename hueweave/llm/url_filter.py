"""URL filters with dated lists: every capture is judged by the entries that were active when it was fetched.

List entries (list, pattern, date, add or remove) become validity intervals per pattern; a capture's URL
gives the patterns that could cover it (the domain suffixes of its host and the prefixes of its path), and
an as-of join keeps the intervals that hold at its fetch date.  DataFrame and SQL functions only.

A verdict depends on URL and date alone, so both are made distinct before anything is joined: a URL or
host with a third of all captures is a few rows by then.  The intervals are a written table: Spark ships
them while they are small and shuffles both sides, with salted keys, beyond that.  The verdicts come back to the captures
under salted keys too, and captures without URL or date, which no verdict meets, are spread by their own hash.

Defined cases: null, empty or unparsable URLs have host '' and are never blocked; a capture without a fetch
date is never blocked; on one date a removal beats an addition; entries with a null list, pattern, date or
action are void; repeated entries count once; hosts and patterns are compared in lower case without a
trailing dot, paths as they are; an empty list blocks nothing; further columns are left out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Workspace

URL = r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]*)(?::[0-9]*)?(/[^?#]*)?"
SALTS = 8
FIRST_DAY, DAYS = "2024-01-01", 366

#: The default lists, (list, pattern, date, action).
ENTRIES = (
    ("spam", "spam-farm.example.org", "2024-01-10", "add"),
    ("spam", "cheap-pills.example.com", "2024-02-01", "add"),
    ("spam", "cheap-pills.example.com", "2024-05-15", "remove"),
    ("spam", "cheap-pills.example.com", "2024-08-01", "add"),
    ("spam", "cheap-pills.example.net", "2024-03-05", "add"),
    ("spam", "cheap-pills.example.net", "2024-10-05", "remove"),
    ("gambling", "casino-win.example.net", "2023-11-20", "add"),
    ("gambling", "casino-win.example.com", "2024-06-30", "add"),
    ("gambling", "free-bets.example.net", "2024-04-01", "add"),
    ("gambling", "free-bets.example.net", "2024-04-01", "remove"),
    ("gambling", "free-bets.example.net", "2024-07-01", "add"),
    ("adult", "adult-x.example.com", "2022-01-01", "add"),
    ("adult", "adult-x.example.net", "2022-01-01", "add"),
    ("adult", "adult-x.example.net", "2024-09-01", "remove"),
    ("tracking", "ads-track.example.com", "2024-01-01", "add"),
    ("tracking", "m.ads-track.example.com", "2024-03-01", "add"),
    ("tracking", "m.ads-track.example.com", "2024-03-20", "remove"),
    ("legal", "tionsh.example.net/de", "2024-05-01", "add"),
    ("legal", "tionsh.example.net/de", "2024-05-25", "remove"),
    ("legal", "blog.tionble.example.com/es", "2024-11-11", "add"),
    ("legal", "m.tiontion.example.com", "2024-12-01", "add"),
)


def default_entries(spark: SparkSession) -> DataFrame:
    rows = ", ".join(f"('{a}', '{b}', DATE '{c}', '{d}')" for a, b, c, d in ENTRIES)
    return spark.sql(f"SELECT * FROM VALUES {rows} AS t(list_name, pattern, listed_on, action)")


def fetch_date(page_id: Column) -> Column:
    """Fetch date of the given pages, which carry none: a day of the year by page id."""
    return F.date_add(F.lit(FIRST_DAY).cast("date"), F.pmod(page_id, F.lit(DAYS)).cast("int"))


def _lower_host(text: Column) -> Column:
    return F.regexp_replace(F.lower(text), r"\.$", "")


def host_of(url: Column) -> Column:
    return _lower_host(F.regexp_extract(F.coalesce(url, F.lit("")), URL, 1))


def url_patterns(url: Column) -> Column:
    """Array of the patterns that cover a URL: domain suffixes and path prefixes; empty without a host."""
    host = host_of(url)
    labels = F.split(host, r"\.")
    steps = F.filter(F.split(F.regexp_extract(F.coalesce(url, F.lit("")), URL, 2), "/"), lambda s: s != "")
    domains = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    paths = F.when(F.size(steps) > 0, F.transform(F.sequence(F.lit(1), F.size(steps)), lambda i: F.concat(host, F.lit("/"), F.array_join(F.slice(steps, F.lit(1), i), "/")))).otherwise(F.array().cast("array<string>"))
    return F.when(host == "", F.array().cast("array<string>")).otherwise(F.array_distinct(F.concat(domains, paths)))


def intervals(entries: DataFrame) -> DataFrame:
    """(list_name, pattern, valid_from, valid_to): valid_to is exclusive, null while still listed."""
    cut = F.instr("pattern", "/")
    pattern = F.when(cut > 0, F.concat(_lower_host(F.substring_index("pattern", "/", 1)), F.expr("substring(pattern, instr(pattern, '/'))"))).otherwise(_lower_host(F.col("pattern")))
    days = (entries.where("list_name IS NOT NULL AND pattern IS NOT NULL AND listed_on IS NOT NULL AND action IN ('add', 'remove')")
            .groupBy("list_name", pattern.alias("pattern"), "listed_on").agg(F.max(F.col("action") == "remove").alias("gone")))
    later = F.lead("listed_on").over(Window.partitionBy("list_name", "pattern").orderBy("listed_on"))
    return days.withColumn("valid_to", later).where("NOT gone").select(
        "list_name", "pattern", F.col("listed_on").alias("valid_from"), "valid_to")


def judge(spark: SparkSession, captures: DataFrame, entries: DataFrame) -> DataFrame:
    """captures(page_id, url, fetched_on) -> page_id, host, fetched_on, blocked, lists, n_entries, listed_since."""
    space = Workspace(spark, "urls")
    valid = space.put(intervals(entries), "intervals")
    salted = valid.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    captures = captures.select("page_id", F.col("url").cast("string").alias("url"), "fetched_on")
    units = (captures.where("url IS NOT NULL AND fetched_on IS NOT NULL").select("url", "fetched_on").distinct()
             .withColumn("pattern", F.explode(url_patterns(F.col("url"))))
             .withColumn("salt", F.pmod(F.xxhash64("url", "fetched_on"), F.lit(SALTS)).cast("int")))
    holds = (F.col("fetched_on") >= F.col("valid_from")) & (F.col("valid_to").isNull() | (F.col("fetched_on") < F.col("valid_to")))
    hits = (units.join(salted, ["pattern", "salt"]).where(holds).groupBy("url", "fetched_on")
            .agg(F.array_join(F.array_sort(F.collect_set("list_name")), ",").alias("lists"),
                 F.count(F.lit(1)).alias("n_entries"), F.min("valid_from").alias("listed_since")))
    own = F.xxhash64("page_id")
    known = F.col("url").isNotNull() & F.col("fetched_on").isNotNull()
    spread = captures.withColumn("salt", F.when(known, F.pmod(own, F.lit(SALTS))).otherwise(own))
    dealt = hits.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return spread.join(dealt, ["url", "fetched_on", "salt"], "left").select(
        "page_id", host_of(F.col("url")).alias("host"), F.col("fetched_on").cast("string").alias("fetched_on"), F.col("n_entries").isNotNull().alias("blocked"),
        F.coalesce("lists", F.lit("")).alias("lists"), F.coalesce("n_entries", F.lit(0)).cast("long").alias("n_entries"), F.col("listed_since").cast("string").alias("listed_since"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge(spark, pages.withColumn("fetched_on", fetch_date(F.col("page_id"))), default_entries(spark))


_ROWS = ", ".join(f"('{a}', '{b}', DATE '{c}', '{d}')" for a, b, c, d in ENTRIES)
SQL = rf"""
WITH e AS (
  SELECT list_name, pattern, listed_on, bool_or(action = 'remove') AS gone
  FROM (VALUES {_ROWS}) AS t(list_name, pattern, listed_on, action) GROUP BY ALL),
p AS (
  SELECT page_id, url, (DATE '{FIRST_DAY}' + (page_id % {DAYS})::INT)::DATE AS fetched_on,
         regexp_replace(lower(regexp_extract(coalesce(url, ''), '{URL}', 1)), '\.$', '') AS host,
         list_filter(string_split(regexp_extract(coalesce(url, ''), '{URL}', 2), '/'), lambda s: s <> '') AS steps
  FROM pages),
k AS (
  SELECT page_id, fetched_on, unnest(list_distinct(list_concat(
    list_transform(range(1, len(string_split(host, '.')) + 1), lambda i: array_to_string(string_split(host, '.')[i:], '.')),
    list_transform(range(1, len(steps) + 1), lambda i: host || '/' || array_to_string(steps[1:i], '/'))))) AS pattern
  FROM p WHERE host <> ''),
c AS (SELECT k.*, l.list_name FROM k JOIN (SELECT DISTINCT list_name, pattern FROM e) l USING (pattern)),
h AS (
  SELECT c.page_id, c.list_name, e.listed_on FROM c ASOF JOIN e
  ON c.list_name = e.list_name AND c.pattern = e.pattern AND c.fetched_on >= e.listed_on WHERE NOT e.gone),
g AS (SELECT page_id, array_to_string(list_sort(list(DISTINCT list_name)), ',') AS lists, count(*) AS n_entries, min(listed_on) AS listed_since FROM h GROUP BY page_id)
SELECT page_id, host, fetched_on::VARCHAR AS fetched_on, n_entries IS NOT NULL AS blocked, coalesce(lists, '') AS lists,
       coalesce(n_entries, 0)::BIGINT AS n_entries, listed_since::VARCHAR AS listed_since
FROM p LEFT JOIN g USING (page_id)
"""
