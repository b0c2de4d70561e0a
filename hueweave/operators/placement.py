"""Where edges go: home machines, proxies, colours, and the copies that cells collect.

``pe`` is a coloured edge table (i, j, i_colour, j_colour).  The collect variants return cell rows
(machine, i, j, i_colour, j_colour), one per cell and edge.  Only ``collect_union`` shuffles: the others work
the cell numbers out inside the row, distinct within it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.colour import PURE
from ..functions.triplets import cell_id

CELL_COLUMNS = ["machine", "i", "j", "i_colour", "j_colour"]


def home_machine(arcs: DataFrame, k: int, seed: int = 7, method: str = "hash") -> DataFrame:
    """Random vertex partition: every arc at the home of its first vertex."""
    return arcs.withColumn("machine", PURE[method](F.col(arcs.columns[0]), k, seed))


def edge_proxy(arcs: DataFrame, k: int, seed: int = 7, method: str = "hash") -> DataFrame:
    """A proxy machine for every arc, drawn by its two ends."""
    a, b = arcs.columns[:2]
    if method == "md5":
        digest = F.md5(F.concat(F.lit(f"{seed}:"), F.col(a).cast("string"), F.lit("-"), F.col(b).cast("string")).cast("binary"))
        return arcs.withColumn("machine", (F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") % k + 1).cast("int"))
    return arcs.withColumn("machine", (F.pmod(F.xxhash64(a, b, F.lit(seed).cast("long")), F.lit(k)) + 1).cast("int"))


def colour_edges(e: DataFrame, colours: DataFrame) -> DataFrame:
    """Colours by two joins with the table (i, colour); for colourings that are tables."""
    a, b = e.columns[:2]
    one = colours.select(F.col("i").alias(a), F.col("colour").alias("i_colour"))
    two = colours.select(F.col("i").alias(b), F.col("colour").alias("j_colour"))
    return e.join(one, a).join(two, b).select(F.col(a).alias("i"), F.col(b).alias("j"), "i_colour", "j_colour")


def colour_edges_inline(e: DataFrame, q: int, seed: int = 7, method: str = "hash") -> DataFrame:
    """The same by column expressions: no join, no shuffle."""
    a, b = (F.col(c) for c in e.columns[:2])
    return e.select(a.alias("i"), b.alias("j"), PURE[method](a, q, seed).alias("i_colour"), PURE[method](b, q, seed).alias("j_colour"))


#: Up to so many colours the cells of an edge are written out as columns, which stay in compiled code.
WRITTEN_OUT = 64


def _each(q: int, f) -> Column:
    return F.array(*[f(F.lit(x)) for x in range(1, q + 1)]) if q <= WRITTEN_OUT else F.transform(F.sequence(F.lit(1), F.lit(q)), f)


def _fan_out(pe: DataFrame, cells: Column) -> DataFrame:
    return pe.select(F.explode(F.array_distinct(cells)).alias("machine"), "i", "j", "i_colour", "j_colour")


def collect_union(pe: DataFrame, triplets: DataFrame) -> DataFrame:
    """Full arcs by three joins with the triplet table and a set union.

    The table has q^3 rows; Spark ships it while it is small and shuffles by the colours beyond that."""
    t = triplets
    roles = (("i < j", ("c1", "c2")), ("i < j", ("c2", "c3")), ("i > j", ("c3", "c1")))
    out = None
    for keep, (x, y) in roles:
        part = pe.where(keep).join(t, (F.col("i_colour") == t[x]) & (F.col("j_colour") == t[y])).select(*CELL_COLUMNS)
        out = part if out is None else out.union(part)
    return out.distinct()


def collect_fanout(pe: DataFrame, q: int, every_second: bool = False) -> DataFrame:
    """Full arcs: ascending ones for the first two sides, descending ones for the closing side.

    ``every_second`` lets all arcs serve as second side, for directed cycles of either rotation.
    """
    a, b = F.col("i_colour"), F.col("j_colour")
    first, second, third = (_each(q, lambda x: cell_id(a, b, x, q)), _each(q, lambda x: cell_id(x, a, b, q)), _each(q, lambda x: cell_id(b, x, a, q)))
    back = F.concat(second, third) if every_second else third
    return _fan_out(pe, F.when(F.col("i") < F.col("j"), F.concat(first, second)).otherwise(back))


def collect_half(pe: DataFrame, q: int) -> DataFrame:
    """Half edges i < j for the sides (1,2), (2,3), (1,3): exactly 3q - 2 copies an edge."""
    a, b = F.col("i_colour"), F.col("j_colour")
    return _fan_out(pe.where("i < j"), F.concat(_each(q, lambda x: cell_id(a, b, x, q)), _each(q, lambda x: cell_id(x, a, b, q)), _each(q, lambda x: cell_id(a, x, b, q))))


def collect_side(pe: DataFrame, q: int, side: int, *more: str) -> DataFrame:
    """Half edges i < j for one side alone, 1 = (1,2), 2 = (2,3), 3 = (1,3): q copies an edge; ``more`` columns stay."""
    a, b = F.col("i_colour"), F.col("j_colour")
    cell = {1: lambda x: cell_id(a, b, x, q), 2: lambda x: cell_id(x, a, b, q), 3: lambda x: cell_id(a, x, b, q)}[side]
    return pe.where("i < j").select(F.explode(_each(q, cell)).alias("machine"), "i", "j", *more)


def collect_induced(pe: DataFrame, q: int) -> DataFrame:
    """Half edges to every cell whose colours include both ends' colours: its whole induced subgraph."""
    a, b = F.col("i_colour"), F.col("j_colour")
    mixed = F.concat(*[_each(q, f) for f in (
        lambda x: cell_id(a, b, x, q), lambda x: cell_id(a, x, b, q), lambda x: cell_id(x, a, b, q),
        lambda x: cell_id(b, a, x, q), lambda x: cell_id(b, x, a, q), lambda x: cell_id(x, b, a, q))])
    same = F.concat(*[F.flatten(_each(q, f)) for f in (
        lambda x: _each(q, lambda y: cell_id(a, x, y, q)), lambda x: _each(q, lambda y: cell_id(x, a, y, q)), lambda x: _each(q, lambda y: cell_id(x, y, a, q)))])
    return _fan_out(pe.where("i < j"), F.when(a == b, same).otherwise(mixed))


def collect_multiset(pe: DataFrame, q: int) -> DataFrame:
    """Half edges with one cell per unordered triplet, numbered as its ascending triplet: q copies an edge."""
    low, high = F.least("i_colour", "j_colour"), F.greatest("i_colour", "j_colour")

    def cell(x):
        one, three = F.least(low, x), F.greatest(high, x)
        return cell_id(one, low + high + x - one - three, three, q)

    return _fan_out(pe.where("i < j"), _each(q, cell))
