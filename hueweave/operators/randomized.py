"""Randomized enumeration: colour, collect to cells, enumerate inside the cells."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions import triplets
from ..functions.colour import PURE, balanced_colour, rand_colour
from ..sources.shared import kept
from . import edges, layout, local, packed, placement, sizes

#: Colours that ``most_rows`` raises to in the kernel.
MOST_COLOURS = 256
COLLECT = {"half": ("half", placement.collect_half), "fanout": ("full", placement.collect_fanout),
           "induced": ("induced", placement.collect_induced), "multiset": ("multiset", placement.collect_multiset)}


def coloured(e: DataFrame, q: int, seed: int = 7, colouring: str = "hash", path: str | None = None) -> DataFrame:
    if colouring in PURE:
        return placement.colour_edges_inline(e, q, seed, colouring)
    v = edges.vertices(e)
    table = rand_colour(v, q, seed, path) if colouring == "rand" else balanced_colour(v, q, seed)
    return placement.colour_edges(e, table)


def cells(e: DataFrame, q: int, seed: int = 7, colouring: str = "hash", collect: str = "half", mode: str = "undirected",
          path: str | None = None, canonical: bool = False) -> tuple[DataFrame, str]:
    """Cell rows of a graph and their form."""
    if mode not in ("undirected", "ascending_cycle", "cycle"):
        raise ValueError(f"unknown mode {mode}")
    if mode != "undirected":
        pe = coloured(edges.arcs(e), q, seed, colouring, path)
        return placement.collect_fanout(pe, q, mode == "cycle"), "cycle" if mode == "cycle" else "full"
    half = edges.half_edges(e, canonical)
    if collect == "union":
        pe = coloured(edges.symmetrise(half), q, seed, colouring, path)
        return placement.collect_union(pe, triplets.table(e.sparkSession, q)), "full"
    form, gather = COLLECT[collect]
    pe = coloured(edges.symmetrise(half) if form == "full" else half, q, seed, colouring, path)
    return gather(pe, q), form


def enumerate_triangles(e: DataFrame, q: int = 2, seed: int = 7, colouring: str = "hash", collect: str = "half", local_method: str = "join",
                        mode: str = "undirected", with_cell: bool = False, path: str | None = None, partitions: int | None = None,
                        canonical: bool = False, most_rows: int | None = None, spill: bool = False) -> DataFrame:
    """Every triangle of ``e`` once: (v1, v2, v3), with its cell if asked for.

    colouring: hash, md5, rand (needs ``path``), balanced.  collect: half, fanout, union, induced, multiset.
    local_method: join, triplet_join, kernel, sides.  mode: undirected, ascending_cycle (directed cycles u > v > w > u
    with u < v < w), cycle (directed cycles of both rotations, smallest vertex first).  The result doesn't
    depend on colouring, collect, local_method or seed.

    Edges move once, to ``partitions`` partitions (one a cell, if not given) by cell number; the joins inside cells add no
    exchange.  In the half form ``join`` collects each side on its own, as ``sides`` does.
    ``canonical`` says that ``e`` holds each edge once as (u, v), u < v, and saves the shuffle that would see to it.
    ``most_rows`` raises q until no cell has more rows, in a counting pass of its own.  ``spill`` sorts the sides of a cell
    instead of building them in memory, for cells larger than that.  ``packed`` refines cells until they fit and lists the triangles
    by a kernel on compressed edges, which are written first.
    """
    hint = local.SPILLING if spill else local.IN_MEMORY
    if local_method not in ("join", "sides", "triplet_join", "kernel", "packed"):
        raise ValueError(f"unknown local method {local_method}")
    if most_rows is not None and local_method == "kernel" and mode == "undirected" and collect == "half" and colouring in PURE:
        # many small cells: lists of edges go to the tasks, not rows to the cells; an unordered cell holds two ordered ones at most
        e = kept(edges.half_edges(e, canonical), "edges")
        q = sizes.fitting_q(e, q, max(1, most_rows // 2), seed, colouring, True, MOST_COLOURS)
        found = packed.found(e, q, seed, colouring, most=6 * e.count() + 1, tasks=partitions)
        return found if with_cell else found.select(*local.OUT)
    if most_rows is not None:
        q = sizes.fitting_q(e, q, most_rows, seed, colouring if colouring in PURE else "hash", canonical)
    half_form = mode == "undirected" and collect == "half"
    if local_method == "sides" and not half_form:
        raise ValueError("sides are collected one by one in the half form of undirected graphs")
    if local_method == "packed":
        if not half_form or colouring not in PURE:
            raise ValueError("packed edges are half edges of undirected graphs with a pure colouring")
        found = packed.found(edges.half_edges(e, canonical), q, seed, colouring, tasks=partitions)
        return found if with_cell else found.select(*local.OUT)
    if half_form and local_method in ("join", "sides"):
        found = local.join_sides(coloured(edges.half_edges(e, canonical), q, seed, colouring, path), q, partitions, hint=hint)
        return found.select("machine", *local.OUT) if with_cell else found.select(*local.OUT)
    rows, form = cells(e, q, seed, colouring, collect, mode, path, canonical)
    if local_method == "kernel":
        if form != "half":
            raise ValueError("the kernel works on the half form")
        found = local.kernel_cells(rows, q, partitions)
    else:
        table = triplets.table(e.sparkSession, q) if local_method == "triplet_join" else None
        found = local.join_cells(layout.by_cell(rows, q ** 3, partitions), q, form, table, hint)
    return found.select("machine", *local.OUT) if with_cell else found.select(*local.OUT)


def counted(e: DataFrame, by: str, q: int = 2, seed: int = 7, colouring: str = "hash", canonical: bool = False,
            parts: tuple[int, int] | None = None) -> DataFrame:
    """Triangles counted where they are found, by 'cells' (machine, n), 'vertices' (i, n) or as parts of the 'total' (n): no triangle becomes a row."""
    return packed.found(edges.half_edges(e, canonical), q, seed, colouring, by, parts=parts)


def counted_in_groups(rows: DataFrame, group: str, item: str, by: str, q: int = 2, seed: int = 7, colouring: str = "hash") -> DataFrame:
    """``counted`` for the graph that links all items of a group, from rows of groups and items: no edge becomes a row either."""
    return packed.found_in_groups(rows, group, item, q, seed, colouring, by)
