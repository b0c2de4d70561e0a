"""The methods as SQL text over registered views and functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .functions import triplets
from .operators import edges as ed


@udtf(returnType="machine: int")
class CellsOfEdge:
    """Cells that a half edge with the given colours is sent to."""

    def eval(self, a: int, b: int, q: int):
        cell = lambda x, y, z: ((x - 1) * q + (y - 1)) * q + z
        for m in sorted({c for x in range(1, q + 1) for c in (cell(a, b, x), cell(x, a, b), cell(a, x, b))}):
            yield (m,)


def register(spark: SparkSession, e: DataFrame, q: int = 2) -> None:
    """Views half_edges(u, v), arcs(i, j), cell_colours(machine, c1, c2, c3); functions vertex_colour(v, q, seed),
    cell_id(c1, c2, c3, q) and the table function cells_of_edge(a, b, q)."""
    half = ed.canonicalise(e)
    half.createOrReplaceTempView("half_edges")
    ed.symmetrise(half).createOrReplaceTempView("arcs")
    triplets.table(spark, q).createOrReplaceTempView("cell_colours")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vertex_colour(v BIGINT, q INT, seed BIGINT) RETURNS INT RETURN CAST(pmod(xxhash64(v, seed), q) + 1 AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_id(c1 INT, c2 INT, c3 INT, q INT) RETURNS INT RETURN ((c1 - 1) * q + (c2 - 1)) * q + c3")
    spark.udtf.register("cells_of_edge", CellsOfEdge)


STANDARD = """
SELECT a.u AS v1, a.v AS v2, b.v AS v3 FROM half_edges a JOIN half_edges b ON a.v = b.u
LEFT SEMI JOIN half_edges c ON c.u = a.u AND c.v = b.v"""


def randomized(q: int = 2, seed: int = 7) -> str:
    """The half form in one statement: a cell's sides are picked by colour, joined under the cell."""
    colour = lambda v: f"vertex_colour({v}, {q}, {seed})"
    return f"""
WITH pe AS (SELECT u, v, {colour('u')} AS a, {colour('v')} AS b FROM half_edges),
one AS (SELECT t.machine, u AS v1, v AS v2 FROM pe JOIN cell_colours t ON a = t.c1 AND b = t.c2),
two AS (SELECT t.machine, u AS v2, v AS v3 FROM pe JOIN cell_colours t ON a = t.c2 AND b = t.c3),
three AS (SELECT t.machine, u AS v1, v AS v3 FROM pe JOIN cell_colours t ON a = t.c1 AND b = t.c3)
SELECT one.machine, one.v1, one.v2, two.v3 FROM one
JOIN two ON one.machine = two.machine AND one.v2 = two.v2
JOIN three ON three.machine = one.machine AND three.v1 = one.v1 AND three.v3 = two.v3"""
