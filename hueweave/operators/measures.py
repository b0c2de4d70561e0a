"""Measures of balance, communication and cost."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import triplets
from ..functions.colour import PURE
from ..sources.edge_list import consume
from . import edges as ed
from . import local, placement, randomized


#: Largest over mean degree from which a graph counts as skewed.
SKEWED = 8.0

#: Triangles of the given tables' graphs at scale 0.001, 0.01 and 0.1, counted by another engine.
EXPECTED = {
    "part_copurchase": (125_968, 413_718, 1_884_488), "supplier_cosupply": (120, 161_700, 124_470_598), "trade_tripartite": (50_463, 591_627, 1_359_210),
    "trade_local": (59, 1_938, 23_608), "customer_month": (681, 2_533, 15_504), "event_next": (455, 109_984, 350_909), "doc_line": (3_710, 20_655, 137_854),
    "page_link": (26, 6_460, 5_858_823), "embedding_near": (53, 71, 3_548),
}


def expected_count(name: str, sf: str) -> int:
    """Triangles that a result on the undirected graph ``name`` must have at scale "0.001", "0.01" or "0.1"."""
    return EXPECTED[name][("0.001", "0.01", "0.1").index(sf)]


def triangle_count(triangles: DataFrame) -> int:
    return triangles.count()


def triangles_per_cell(triangles: DataFrame, q: int) -> DataFrame:
    """(machine, triangles, share), cells without triangles included."""
    return shares(triangles.groupBy("machine").agg(F.count(F.lit(1)).alias("n")), q)


def shares(held: DataFrame, q: int) -> DataFrame:
    """(machine, triangles, share) of the counts (machine, n) of cells that have any."""
    every = triplets.table(held.sparkSession, q).select("machine")
    full = every.join(held, "machine", "left").select("machine", F.coalesce("n", F.lit(0)).cast("long").alias("triangles"))
    total = F.sum("triangles").over(Window.partitionBy(F.lit(0)))
    return full.withColumn("share", F.when(total > 0, F.col("triangles") / total).otherwise(0.0))


def rows_per_cell(cells: DataFrame, q: int) -> DataFrame:
    """(machine, edges): edge copies in each cell, zeros kept."""
    held = cells.groupBy("machine").agg(F.count(F.lit(1)).alias("n"))
    return (triplets.table(cells.sparkSession, q).select("machine").join(held, "machine", "left")
            .select("machine", F.coalesce("n", F.lit(0)).cast("long").alias("edges")))


def vertices_per_colour(vertices: DataFrame, q: int, seed: int = 7, method: str = "hash") -> DataFrame:
    return vertices.groupBy(PURE[method](F.col("i"), q, seed).alias("colour")).agg(F.count(F.lit(1)).alias("vertices"))


def wedge_load(paths: DataFrame, q: int) -> DataFrame:
    """(machine, wedges): intermediate rows of each cell."""
    held = paths.groupBy("machine").agg(F.count(F.lit(1)).alias("n"))
    return (triplets.table(paths.sparkSession, q).select("machine").join(held, "machine", "left")
            .select("machine", F.coalesce("n", F.lit(0)).cast("long").alias("wedges")))


def standard_wedges(edges: DataFrame) -> DataFrame:
    """One row (wedges): ascending paths that the plain method forms, from degrees alone."""
    d_in = edges.groupBy(F.col("v").alias("x")).agg(F.count(F.lit(1)).alias("a"))
    d_out = edges.groupBy(F.col("u").alias("x")).agg(F.count(F.lit(1)).alias("b"))
    return d_in.join(d_out, "x").agg(F.coalesce(F.sum(F.col("a") * F.col("b")), F.lit(0)).alias("wedges"))


def imbalance(df: DataFrame, column: str) -> DataFrame:
    """One row over a per-cell table: cells, total, mean, largest, smallest, max_over_mean, cv, gini."""
    x = df.select(F.col(column).cast("double").alias("x")).withColumn("r", F.row_number().over(Window.orderBy("x")))
    out = x.agg(F.count(F.lit(1)).alias("cells"), F.sum("x").alias("total"), F.avg("x").alias("mean"), F.max("x").alias("largest"), F.min("x").alias("smallest"),
                F.stddev_pop("x").alias("sd"), F.sum(F.col("x") * F.col("r")).alias("rx"))
    some = F.col("total") > 0
    return out.select("cells", "total", "mean", "largest", "smallest",
                      F.when(some, F.col("largest") / F.col("mean")).otherwise(0.0).alias("max_over_mean"),
                      F.when(some, F.col("sd") / F.col("mean")).otherwise(0.0).alias("cv"),
                      F.when(some, (2 * F.col("rx") / F.col("total") - F.col("cells") - 1) / F.col("cells")).otherwise(0.0).alias("gini"))


def degree_skew(edges: DataFrame) -> DataFrame:
    """One row: n, max and mean degree, max over mean, 99th percentile over mean, edge ends at the top hundredth.

    From the histogram of degrees, so that no window holds the vertices.
    """
    hist = ed.degrees(edges).groupBy("deg").agg(F.count(F.lit(1)).alias("c"))
    n = F.sum("c").over(Window.partitionBy(F.lit(0)))
    top = F.floor(n / 100) + (n % 100 > 0).cast("long")
    down = Window.orderBy(F.desc("deg"))
    seen = hist.withColumn("n", n).withColumn("top", top).withColumn("upto", F.sum("c").over(down))
    taken = F.greatest(F.lit(0), F.least(F.col("c"), F.col("top") - (F.col("upto") - F.col("c"))))
    mean = F.sum(F.col("deg") * F.col("c")) / F.sum("c")
    return seen.agg(F.sum("c").alias("n"), F.max("deg").alias("max_deg"), mean.alias("mean_deg"), (F.max("deg") / mean).alias("max_over_mean"),
                    (F.max(F.when(F.col("upto") >= F.col("n") * 0.01, F.col("deg"))) / mean).alias("p99_over_mean"),
                    (F.sum(F.col("deg") * taken) / F.sum(F.col("deg") * F.col("c"))).alias("top_share"))


def profile(edges: DataFrame) -> DataFrame:
    """One row: n, m, max_deg, wedges of an undirected graph."""
    deg = ed.degrees(edges)
    return deg.agg(F.count(F.lit(1)).alias("n"), (F.coalesce(F.sum("deg"), F.lit(0)) / 2).cast("long").alias("m"), F.coalesce(F.max("deg"), F.lit(0)).alias("max_deg"),
                   F.coalesce(F.sum((F.col("deg") * (F.col("deg") - 1) / 2).cast("long")), F.lit(0)).alias("wedges"))


def skew_class(max_over_mean: Column) -> Column:
    """'high' where the largest degree is at least SKEWED times the mean."""
    return F.when(max_over_mean >= SKEWED, "high").otherwise("low")


def full_profile(base: DataFrame, total: DataFrame, kind: str = "undirected") -> DataFrame:
    """One row: n, m, kind, max_deg, wedges, skew, triangles: what a table of data sets lists, from one row of ``profile`` and one of the triangles' count."""
    mean = 2 * F.col("m") / F.greatest(F.col("n"), F.lit(1))
    return base.crossJoin(total).select("n", "m", F.lit(kind).alias("kind"), "max_deg", "wedges", skew_class(F.col("max_deg") / mean).alias("skew"), "triangles")


def load_against_expected(cells: DataFrame, m: int, q: int) -> DataFrame:
    """(machine, edges, expected, ratio) of the half form: measured copies over m / q^2 for every different side of the cell."""
    c1, c2, c3 = triplets.decode(F.col("machine"), q)
    expected = F.when((c1 == c2) & (c2 == c3), expected_cell_edges(m, q, True, "half")).otherwise(expected_cell_edges(m, q, False, "half"))
    return rows_per_cell(cells, q).withColumn("expected", expected).withColumn("ratio", F.when(F.col("expected") > 0, F.col("edges") / F.col("expected")).otherwise(0.0))


def theory(spark: SparkSession, n: int, m: int, ks: tuple[int, ...]) -> DataFrame:
    """(k, edge_bound, triangle_bound, linear_regime) of a graph for each number of machines."""
    rows = [(k, float(edge_bound(n, m, k)), float(triangle_bound(n, m, k)), linear_regime(n, m, k)) for k in ks]
    return spark.createDataFrame(rows, "k long, edge_bound double, triangle_bound double, linear_regime boolean")


# --- closed forms --------------------------------------------------------------------------------

def replication(variant: str, m: int, same: int, q: int) -> int:
    """Rows that a collect variant makes of m undirected edges, ``same`` of them between equal colours."""
    return {"union": m * 3 * q - same, "fanout": m * 3 * q - same, "half": m * (3 * q - 2), "multiset": m * q,
            "induced": (m - same) * (6 * q - 6) + same * (3 * q * q - 3 * q + 1)}[variant]


def expected_cell_edges(m: int, q: int, same_colour_cell: bool = False, variant: str = "fanout") -> float:
    """Expected rows of one cell: three sides of m / q^2 ascending edges each, or fewer where sides coincide."""
    if variant == "half":
        return m / (q * q) * (1 if same_colour_cell else 3)
    return m / (q * q) * (2 if same_colour_cell else 3)


def edge_bound(n: int, m: int, k: int) -> float:
    return max(m / k ** (2 / 3), n / k ** (1 / 3))


def triangle_bound(n: int, m: int, k: int) -> float:
    return max(m ** 1.5 / k, n ** 1.5 / k ** 0.5)


def linear_regime(n: int, m: int, k: int) -> bool:
    """Whether the first term of the edge bound rules, so that speed-up is linear in k."""
    return m > n * k ** (1 / 3)


def speedup(seconds_by_k: dict[int, float]) -> dict[int, dict[str, float]]:
    """Speed-up and efficiency over the smallest k."""
    base = min(seconds_by_k)
    return {k: {"speedup": seconds_by_k[base] / s, "efficiency": seconds_by_k[base] / s / (k / base)} for k, s in sorted(seconds_by_k.items())}


# --- measurements that run something -------------------------------------------------------------

def seed_sweep(e: DataFrame, q: int, seeds: list[int], method: str = "hash") -> DataFrame:
    """(machine, mean_edges, sd_edges, max_edges) of the half form over several colourings, in one job."""
    half = ed.canonicalise(e)
    parts = [placement.collect_half(placement.colour_edges_inline(half, q, s, method), q).groupBy("machine").agg(F.count(F.lit(1)).alias("n")) for s in seeds]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("machine").agg((F.sum("n") / F.lit(len(seeds))).alias("mean_edges"), F.stddev_pop("n").alias("sd_edges"), F.max("n").alias("max_edges"))


def cell_times(e: DataFrame, q: int, seed: int = 7) -> list[tuple[int, float, int]]:
    """(cell, seconds, triangles) of every cell run alone, one after the other; q^3 runs."""
    rows, _ = randomized.cells(e, q, seed)
    rows = rows.persist()
    rows.count()
    out = []
    for machine in range(1, q ** 3 + 1):
        start = time.perf_counter()
        n = local.enumerate_cell(rows, machine, q).count()
        out.append((machine, time.perf_counter() - start, n))
    rows.unpersist()
    return out


def times_in_one_run(e: DataFrame, q: int, seed: int = 7, canonical: bool = False) -> DataFrame:
    """(machine, seconds, triangles): every cell's own time inside one parallel run of the kernel, a task a cell."""
    rows, _ = randomized.cells(e, q, seed, canonical=canonical)
    return local.kernel_cells(rows, q, timed=True)


def timed(df: DataFrame) -> float:
    """Seconds to run a plan to its end."""
    start = time.perf_counter()
    consume(df)
    return time.perf_counter() - start


def run_with_limit(spark: SparkSession, make, seconds: float) -> tuple[str, float]:
    """('done' or 'stop', seconds): runs a plan and cancels its job group at the time limit."""
    import threading

    group, start = f"limit-{time.time_ns()}", time.perf_counter()
    stopped = threading.Event()

    def cancel():
        stopped.set()
        spark.sparkContext.cancelJobGroup(group)

    timer = threading.Timer(seconds, cancel)
    spark.sparkContext.setJobGroup(group, "time limit", interruptOnCancel=True)
    timer.start()
    try:
        consume(make())
        return "done", time.perf_counter() - start
    except Exception:
        if stopped.is_set():
            return "stop", time.perf_counter() - start
        raise
    finally:
        timer.cancel()
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
