"""Choosing blocks before any bitmap or cell is read, from the catalog's bounds of axes and values."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.query.ast import And, Dim, Node, Or, Value


def may_hold(node: Node, var: str | None = None):
    """A condition on catalog rows that every block with hits fulfils; leaves that the catalog does not bound let all blocks pass.

    The catalog bounds the variable ``var`` as vmin and vmax, or without one every variable under its own name.
    """
    if isinstance(node, And | Or):
        parts = [may_hold(p, var) for p in node.parts]
        return reduce((lambda a, b: a & b) if isinstance(node, And) else (lambda a, b: a | b), parts)
    if isinstance(node, Dim):
        return (F.col(f"{node.axis}_hi") >= node.lo) & (F.col(f"{node.axis}_lo") <= node.hi)
    if isinstance(node, Value) and var in (None, node.var):
        least, most = (F.col("vmin"), F.col("vmax")) if var else (F.col(f"{node.var}_lo"), F.col(f"{node.var}_hi"))
        c = least.isNotNull()
        if node.lo != -math.inf:
            c = c & ((most >= node.lo) if node.lo_in else (most > node.lo))
        if node.hi != math.inf:
            c = c & ((least <= node.hi) if node.hi_in else (least < node.hi))
        return c
    return F.lit(True)


def prune_blocks(catalog: DataFrame, node: Node, var: str) -> DataFrame:
    """block_id of the blocks that may hold hits of a predicate without NOT."""
    return catalog.where(may_hold(node, var)).select("block_id")


def super_blocks(catalog: DataFrame, size: int = 4096) -> DataFrame:
    """The same bounds over groups of blocks: a table small enough to look at first."""
    bounds = [(F.min if c.endswith("_lo") or c == "vmin" else F.max)(c).alias(c) for c in catalog.columns if c.endswith(("_lo", "_hi")) or c in ("vmin", "vmax")]
    return catalog.groupBy(F.floor(F.col("block_id") / size).alias("super_id")).agg(*bounds, F.sum("n").alias("n"), F.count("*").alias("blocks"))


def span(bounds: DataFrame, node: Node) -> tuple[int, int]:
    """First and last block that may hold hits; an empty range if there is none."""
    lo, hi = bounds.where(may_hold(node)).agg(F.min("block_id"), F.max("block_id")).first()
    return (0, -1) if lo is None else (lo, hi)
