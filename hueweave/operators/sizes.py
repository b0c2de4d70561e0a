"""Sizes of cells before any edge is copied, from the counts of the colour pairs."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.colour import PURE
from . import edges as ed


def pair_counts(e: DataFrame, q: int, seed: int = 7, method: str = "hash", canonical: bool = False) -> DataFrame:
    """(a, b, n): canonical edges by the colours of their ends, q^2 rows at most."""
    half = ed.half_edges(e, canonical)
    return half.groupBy(PURE[method](F.col("u"), q, seed).alias("a"), PURE[method](F.col("v"), q, seed).alias("b")).agg(F.count(F.lit(1)).alias("n"))


def largest_cell(e: DataFrame, q: int, seed: int = 7, method: str = "hash", canonical: bool = False) -> int:
    """Rows of the largest cell in the half form, exactly; q^2 numbers come to the driver."""
    n = {(r.a, r.b): r.n for r in pair_counts(e, q, seed, method, canonical).collect()}
    sides = lambda x, y, z: sum(n.get(p, 0) for p in {(x, y), (y, z), (x, z)})
    return max((sides(*c) for c in product(range(1, q + 1), repeat=3)), default=0)


def fitting_q(e: DataFrame, q: int, most_rows: int, seed: int = 7, method: str = "hash", canonical: bool = False, most_q: int = 64) -> int:
    """The smallest number of colours from q on with no cell above ``most_rows`` rows.

    Steps to the q that the measured excess asks for; an error beyond ``most_q``, where cells of a few rows would be no help.
    """
    if most_rows < 1:
        raise ValueError("most_rows must be at least 1")
    while True:
        rows = largest_cell(e, q, seed, method, canonical)
        if rows <= most_rows:
            return q
        if q >= most_q:
            raise ValueError(f"a cell has {rows} rows at {q} colours")
        q = min(most_q, max(q + 1, int(q * (rows / most_rows) ** 0.5)))
