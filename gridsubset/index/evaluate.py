"""From predicates to result bits: probe the index, look at end bins, make axis bits, and combine per block."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsubset.index.binning import Bins
from gridsubset.index.blocks import span
from gridsubset.index.build import FANOUT
from gridsubset.index.dims import coord_bits, dim_bits
from gridsubset.model.grid import bit
from gridsubset.query.ast import And, Coord, Dim, Node, Nothing, Or, Value, merged, positive
from gridsubset.tables import cut

NARROW_FROM = 1024


def in_range(p: Value) -> Column:
    v = F.col(p.var)
    c = ~F.isnan(v) & v.isNotNull()
    if p.lo != -math.inf:
        c = c & ((v >= p.lo) if p.lo_in else (v > p.lo))
    if p.hi != math.inf:
        c = c & ((v <= p.hi) if p.hi_in else (v < p.hi))
    return c


def vectors(whole: list[int], count: int, fanout: int = FANOUT) -> list[tuple[int, int]]:
    """(level, bin) list that covers the bins: whole groups from the high level, the rest from the low one."""
    inside, out, done = set(whole), [], set()
    for b in whole:
        g = b // fanout
        members = range(g * fanout, min((g + 1) * fanout, count))
        if all(m in inside for m in members):
            if g not in done:
                out.append((1, g))
                done.add(g)
        else:
            out.append((0, b))
    return out


def _any(pairs: list[tuple[int, int]]) -> Column:
    by: dict[int, list[int]] = {}
    for level, b in pairs:
        by.setdefault(level, []).append(b)
    return reduce(lambda a, b: a | b, [(F.col("level") == level) & F.col("bin_id").isin(bs) for level, bs in by.items()], F.lit(False))


@dataclass(frozen=True)
class Within:
    """The blocks that can hold hits: a range, and the blocks in it that all other conditions left, where they were looked at first."""

    lo: int
    hi: int
    alive: DataFrame | None = None


def value_bits(st, p: Value, mode: str = "exact", multilevel: bool = True, within: Within | None = None) -> DataFrame:
    """block_id, bm of a value range. ``mode``: exact, outer (end bins whole) or inner (end bins dropped)."""
    bins: Bins = st.bins[p.var]
    whole, part = bins.probe(p.lo, p.hi, p.lo_in, p.hi_in)
    if mode == "outer":
        whole, part = sorted([*whole, *part]), []
    pairs = vectors(whole, bins.count) if multilevel else [(0, b) for b in whole]
    own = st.index.where((F.col("variable") == p.var) & _any(pairs))
    if within:
        own = own.where(F.col("block_id").between(within.lo, within.hi))
    own = own.select("block_id", "bm")
    if mode == "exact" and part:
        own = own.unionByName(edge_bits(st, p, part, within))
    return own.groupBy("block_id").agg(F.bitmap_or_agg("bm").alias("bm"))


def edge_bits(st, p: Value, part: list[int], within: Within | None = None) -> DataFrame:
    """block_id, bm of the values of the end bins that are in range: only blocks with bits in these bins, and of these only ``within``, are read."""
    edge = st.index.where((F.col("variable") == p.var) & (F.col("level") == 0) & F.col("bin_id").isin(part)).select("block_id").distinct()
    cells = st.near(within.lo, within.hi) if within else st.cells
    if within and within.alive is not None:
        edge = edge.join(within.alive, "block_id", "left_semi")
    cells = cells.select("block_id", "pos", p.var).where(in_range(p)).join(edge, "block_id", "left_semi")
    return cells.where(st.bins[p.var].of(F.col(p.var)).isin(part)).groupBy("block_id").agg(F.bitmap_construct_agg(bit(st.grid.block_len)).alias("bm"))


def _leaf(st, node: Node, mode: str, within: Within | None) -> DataFrame:
    if isinstance(node, Value):
        return value_bits(st, node, mode, within=within)
    if isinstance(node, Dim):
        return dim_bits(st.spark, st.grid, node.axis, [(node.lo, node.hi)], (within.lo, within.hi) if within else None)
    if isinstance(node, Coord):
        return coord_bits(st.spark, st.grid, node.name, node.condition)
    return st.spark.range(0).select(F.col("id").alias("block_id"), F.lit(b"").alias("bm"))


def bits_of(st, node: Node, mode: str = "exact", within: Within | None = None) -> DataFrame:
    """block_id, bm of a tree without NOT. A block that lacks a row for a conjunct has no bits, so rows are counted."""
    if not isinstance(node, And | Or):
        return _leaf(st, node, mode, within)
    parts = [bits_of(st, p, mode, within) for p in node.parts]
    every = reduce(DataFrame.unionByName, parts)
    if isinstance(node, Or):
        return every.groupBy("block_id").agg(F.bitmap_or_agg("bm").alias("bm"))
    both = every.groupBy("block_id").agg(F.bitmap_and_agg("bm").alias("bm"), F.count("*").alias("k"))
    return both.where(F.col("k") == len(parts)).select("block_id", "bm")


def has_ends(st, node: Node) -> bool:
    """Whether some value range has bins that need a look at the cells."""
    if isinstance(node, And | Or):
        return any(has_ends(st, p) for p in node.parts)
    return isinstance(node, Value) and bool(st.bins[node.var].probe(node.lo, node.hi, node.lo_in, node.hi_in)[1])


def narrowed(st, node: Node) -> Within:
    """Looks at the bounds of blocks, then, for conjunctions with end bins, at the index alone: cells are read where all conditions may still hold."""
    lo, hi = span(st.bounds, node)
    if not isinstance(node, And) or lo > hi or not has_ends(st, node):
        return Within(lo, hi)
    left = bits_of(st, node, "outer", Within(lo, hi)).where(F.bitmap_count("bm") > 0).select("block_id")
    left = cut(left)
    lo, hi = left.agg(F.min("block_id"), F.max("block_id")).first()
    return Within(0, -1) if lo is None else Within(lo, hi, left)


def evaluate(st, node: Node, parallelism: int | None = None, narrow_from: int = NARROW_FROM) -> DataFrame:
    """block_id, bm, n_ones of the blocks with hits. ``parallelism`` fixes the number of tasks that load and combine the index's parts.

    Grids of ``narrow_from`` blocks on are narrowed first; below, the jobs for that cost more than they save.
    """
    own = replace(st, index=st.index.coalesce(parallelism)) if parallelism else st
    tree = merged(positive(node, st.grid))
    within = narrowed(st, tree) if st.bounds is not None and st.grid.blocks >= narrow_from else None
    rb = bits_of(own, tree, within=within)
    return rb.withColumn("n_ones", F.bitmap_count("bm")).where("n_ones > 0")


def selectivity(rb: DataFrame, cells: int) -> DataFrame:
    """hits, cells and their ratio, before any cell is read."""
    return rb.agg(F.coalesce(F.sum("n_ones"), F.lit(0)).cast("long").alias("hits")).withColumns({"cells": F.lit(cells).cast("long"), "fraction": F.col("hits") / F.lit(cells)})
