"""Connected components by alternating star contractions, without collecting links anywhere.

Each round points every node's larger neighbours at its smallest one, then its smaller ones; the links
become stars around each component's smallest id in a logarithmic number of rounds.  Minima are
pre-aggregated before the shuffle; rounds are written tables.  A node with more than 1 / HUBS of all links (and at
least HUB_LINKS of them) is a hub: there are fewer than 2 * HUBS of them, so their minima are shipped to the
links, and the links of a hub, which may be a third of all, stay spread over the tasks they are in.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Workspace


def _digest(links: DataFrame) -> tuple:
    row = links.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("x")).first()
    return row["n"], row["x"]


HUBS, HUB_LINKS = 50_000, 100
#: Links a written file holds at least, so that small rounds are not many small files.
LINKS_A_FILE = 500_000


def components(space: Workspace, links: DataFrame, name: str) -> DataFrame:
    """links(a, b) -> (node, component) for every node of a link; component is its smallest node.

    Null ends and self-links are ignored; no links give no rows.
    """
    now = space.put(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), f"{name}0")
    before, k = _digest(now), 0
    while before[0]:
        k += 1
        both = now.select(F.col("u").alias("x"), F.col("v").alias("y")).unionByName(now.select(F.col("v").alias("x"), F.col("u").alias("y")))
        least = both.groupBy("x").agg(F.min("y").alias("m"), F.count(F.lit(1)).alias("n")).select("x", F.least("x", "m").alias("m"), "n")
        hubs = F.broadcast(least.where(F.col("n") > max(HUB_LINKS, before[0] // HUBS)).select("x", "m"))  # fewer than 2 * HUBS rows
        up = both.where("y > x")
        met = up.join(hubs, "x").select("x", "y", "m").unionByName(up.join(hubs, "x", "left_anti").join(least.select("x", "m"), "x").select("x", "y", "m"))
        large = met.select(F.col("y").alias("u"), F.col("m").alias("v")).distinct()
        lowest = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (large.join(lowest, "u").select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
                 .select("e.u", "e.v").where("u <> v").distinct())
        following = space.put(small.coalesce(max(1, before[0] // LINKS_A_FILE)), f"{name}{k}")
        after = _digest(following)
        space.drop(f"{name}{k - 1}")
        now = following
        if after == before:
            break
        before = after
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        now.select(F.col("v").alias("node"), F.col("v").alias("component"))).distinct()
