"""Cliques of r vertices on cells of r colours."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.colour import PURE
from . import edges as ed
from . import packed
from .local import IN_MEMORY

MOST_PARTITIONS = 4096


def side(half: DataFrame, a: int, b: int, r: int, q: int, seed: int = 7, method: str = "hash") -> DataFrame:
    """(cell, u, v): canonical edges at every cell where they can join members a and b, 0 <= a < b < r; q^(r-2) copies.

    Rows lie in partition "cell modulo partitions", one partition a cell up to MOST_PARTITIONS."""
    free = [sum(d * q ** (r - 1 - k) for k, d in zip((k for k in range(r) if k not in (a, b)), digits)) for digits in product(range(q), repeat=r - 2)]
    digit = lambda c, k: (PURE[method](F.col(c), q, seed) - 1) * q ** (r - 1 - k)
    rows = half.withColumn("base", digit("u", a) + digit("v", b)).select(
        "u", "v", "base", F.explode(F.array(*map(F.lit, free))).alias("free")).select((F.col("base") + F.col("free") + 1).cast("int").alias("cell"), "u", "v")
    return rows.repartitionById(min(q ** r, MOST_PARTITIONS), "cell")


def supported(half: DataFrame, least: int, seed: int = 7) -> DataFrame:
    """Canonical edges in at least ``least`` triangles."""
    sides = F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a, b in (("v1", "v2"), ("v2", "v3"), ("v1", "v3"))])
    held = packed.found(half, 2, seed).select(F.explode(sides).alias("x")).groupBy("x.u", "x.v").agg(F.count(F.lit(1)).alias("n"))
    return held.where(F.col("n") >= least).select("u", "v")


def enumerate_cliques(e: DataFrame, r: int, q: int = 2, seed: int = 7, method: str = "hash") -> DataFrame:
    """(members): ascending vertex arrays of all r-cliques, r >= 2.

    The cell of a clique is the tuple of its members' colours; q^r cells.  Every edge is sent to the cells of each
    pair of sides, and the joins meet inside a cell without another exchange: a hub's edges are split over the colours of the
    other members.  From r = 4 on only edges in r - 2 triangles are sent, as all edges of a clique are.
    """
    if r < 2:
        raise ValueError("r must be at least 2")
    half = supported(ed.canonicalise(e), r - 2, seed) if r > 3 else ed.canonicalise(e)
    at = lambda a, b: side(half, a, b, r, q, seed, method).select(
        "cell", F.col("u").alias(f"m{a + 1}"), F.col("v").alias(f"m{b + 1}")).hint(IN_MEMORY)
    grown = at(0, 1)
    for n in range(2, r):
        grown = grown.join(at(n - 1, n), ["cell", f"m{n}"])
        for k in range(n - 1):
            grown = grown.join(at(k, n), ["cell", f"m{k + 1}", f"m{n + 1}"], "left_semi")
    return grown.select(F.array(*[F.col(f"m{k}") for k in range(1, r + 1)]).alias("members"))


def clique_cells(cliques: DataFrame, r: int, q: int = 2, seed: int = 7, method: str = "hash") -> DataFrame:
    """(cell, cliques): how many cliques each of the q^r cells owns; cells without any are left out."""
    cell = F.lit(0)
    for k in range(r):
        cell = cell * q + PURE[method](F.col("members")[k], q, seed) - 1
    return cliques.groupBy((cell + 1).cast("int").alias("cell")).agg(F.count(F.lit(1)).alias("cliques"))
