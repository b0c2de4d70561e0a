"""Cost-based choice of method and number of colours, from two aggregates of the graph."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import edges as ed
from ..operators import local, measures, randomized, standard
from ..operators.sizes import fitting_q, largest_cell

__all__ = ["Choice", "Stats", "choose", "fitting_q", "largest_cell", "planned", "prune_pendant", "run_waves", "stats", "wave_filter"]


@dataclass(frozen=True)
class Stats:
    n: int
    m: int
    wedges: int
    max_deg: int


@dataclass(frozen=True)
class Choice:
    method: str
    q: int
    rows_standard: int
    rows_randomized: int
    waves: int


def stats(e: DataFrame, canonical: bool = False) -> Stats:
    half = ed.half_edges(e, canonical)
    a, b = measures.profile(half).first(), measures.standard_wedges(half).first()
    return Stats(a["n"], a["m"], b["wedges"], a["max_deg"])


def choose(s: Stats, cores: int, memory_rows: int = 20_000_000) -> Choice:
    """standard moves about m + wedges rows and randomized (3q - 2) m, its wedges staying in their cells.

    q is the smallest with three cells a core and cells of at most ``memory_rows`` rows; where that alone
    moves more than standard, cells may spill and q falls back to the largest that moves less.  ``waves``
    says in how many rounds to run the cells, to bound the shuffle on disk.
    """
    q = 1
    while q ** 3 < 3 * cores or 3 * s.m / (q * q) > memory_rows:
        q += 1
    plain = s.m + s.wedges
    while q > 2 and (3 * q - 2) * s.m > plain:
        q -= 1
    moved = (3 * q - 2) * s.m
    return Choice("standard" if moved >= plain else "randomized", q, plain, moved, max(1, -(-moved // (memory_rows * max(cores, 1)))))


def wave_filter(q: int, waves: int, wave: int) -> Column:
    """Condition that keeps the cells of one wave: consecutive cells, which share first colours and so their edges."""
    size = -(-q ** 3 // waves)
    return F.floor((F.col("machine") - 1) / size) == wave


def run_waves(e: DataFrame, q: int, waves: int, path: str, seed: int = 7, canonical: bool = False, method: str = "hash") -> DataFrame:
    """All triangles, cell by cell in ``waves`` rounds: each round collects the edges of its cells only, and its triangles are
    written below ``path`` before the next begins.  So the shuffle on disk is bounded by a round, and a run that was
    broken off goes on behind its last finished round."""
    spark, size = e.sparkSession, -(-q ** 3 // waves)
    pe = randomized.coloured(ed.half_edges(e, canonical), q, seed, method)
    jvm = spark.sparkContext._jvm
    for wave in range(-(-q ** 3 // size)):
        done = jvm.org.apache.hadoop.fs.Path(f"{path}/wave={wave}/_SUCCESS")
        if not done.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(done):
            local.join_sides(pe, q, size, wave_filter(q, waves, wave)).write.mode("overwrite").parquet(f"{path}/wave={wave}")
    return spark.read.schema("machine int, v1 long, v2 long, v3 long, wave int").parquet(path)


def planned(e: DataFrame, cores: int, canonical: bool = False, memory_rows: int = 20_000_000) -> DataFrame:
    """Triangles by the method and the number of colours that ``choose`` takes for this graph; cells that it leaves larger
    than ``memory_rows`` are joined by sorting, which spills."""
    s = stats(e)
    c = choose(s, cores, memory_rows)
    if c.method == "standard":
        return standard.two_join(e, canonical=canonical)
    if 3 * s.m / c.q ** 2 > memory_rows:
        return randomized.enumerate_triangles(e, c.q, canonical=canonical, spill=True)
    return randomized.enumerate_triangles(e, c.q, local_method="kernel", canonical=canonical)


def prune_pendant(edges: DataFrame, rounds: int = 1) -> DataFrame:
    """Edges without vertices of degree 1, which no triangle holds; repeated ``rounds`` times."""
    for _ in range(rounds):
        lone = ed.degrees(edges).where("deg = 1").select("i")
        edges = edges.join(lone.withColumnRenamed("i", "u"), "u", "left_anti").join(lone.withColumnRenamed("i", "v"), "v", "left_anti").select("u", "v")
    return edges
