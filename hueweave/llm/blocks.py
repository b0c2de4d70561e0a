"""Bounded all-against-all work on groups of any size, and streaming kernels over sorted groups."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def block_pairs(rows: DataFrame, size: Column, block: int, spread: Column) -> DataFrame:
    """Copy each row of a group of ``size`` rows to the block pairs it belongs to: adds lo, hi and side.

    A group is dealt into ceil(size / block) blocks by hash; a pair (lo, hi) meets in one task as side 0
    (block lo) and side 1 (block hi), and a block meets itself as side 0 alone.
    """
    blocks = F.greatest(F.ceil(size / F.lit(block)).cast("int"), F.lit(1))
    own = F.pmod(spread, blocks).cast("int")
    meets = F.transform(F.sequence(F.lit(0), blocks - 1), lambda o: F.struct(
        F.least(o, own).alias("lo"), F.greatest(o, own).alias("hi"), (own > o).cast("int").alias("side")))
    return rows.withColumn("_p", F.explode(meets)).select(*rows.columns, "_p.lo", "_p.hi", "_p.side")


def map_groups(rows: DataFrame, keys: list[str], kernel: Callable[[pa.Table], pa.Table | None], schema: str) -> DataFrame:
    """Apply ``kernel`` to each group of equal long ``keys``: one shuffle, one sort, no call per group to Spark.

    Groups must be bounded; a group is held in memory whole.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None

        def groups(table: pa.Table, last: bool):
            change = np.zeros(table.num_rows, bool)
            for k in keys:
                x = table.column(k).to_numpy()
                change[1:] |= x[1:] != x[:-1]
            cuts = [0, *np.flatnonzero(change).tolist()]
            ends = [*cuts[1:], table.num_rows]
            if not last:
                cuts, ends = cuts[:-1], ends[:-1]
            parts = [out for a, b in zip(cuts, ends) if (out := kernel(table.slice(a, b - a))) is not None and out.num_rows]
            rest = None if last else table.slice(ends[-1] if ends else 0)
            return parts, rest

        for batch in batches:
            if not batch.num_rows:
                continue
            new = pa.Table.from_batches([batch])
            held = new if held is None else pa.concat_tables([held, new]).combine_chunks()
            parts, held = groups(held, False)
            if parts:
                yield from pa.concat_tables(parts).combine_chunks().to_batches()
        if held is not None and held.num_rows:
            parts, _ = groups(held, True)
            if parts:
                yield from pa.concat_tables(parts).combine_chunks().to_batches()

    return rows.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, schema)
