"""The grid: cells addressed by row-major position, axes, coordinate tables and variables.

A position is the sum of axis ids times strides, the last axis having stride 1. ``block_id`` is the position divided by the block length,
``bit`` the remainder; both are 0-based and go straight into the native bitmap functions.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_BLOCK = 32_768
BLOCK = 4096


@dataclass(frozen=True)
class Axis:
    name: str
    length: int


@dataclass(frozen=True)
class Grid:
    """``cells``: pos, block_id and the variables; ``coords``: coordinate name -> (axis, DataFrame id, coord)."""

    name: str
    cells: DataFrame
    axes: tuple[Axis, ...]
    variables: tuple[str, ...]
    coords: dict[str, tuple[str, DataFrame]] = field(default_factory=dict)
    block_len: int = BLOCK

    @property
    def size(self) -> int:
        n = 1
        for a in self.axes:
            n *= a.length
        return n

    @property
    def blocks(self) -> int:
        return -(-self.size // self.block_len)

    def axis(self, name: str) -> int:
        for i, a in enumerate(self.axes):
            if a.name == name:
                return i
        raise KeyError(f"no axis {name} in {self.name}")

    def stride(self, i: int) -> int:
        n = 1
        for a in self.axes[i + 1 :]:
            n *= a.length
        return n

    def axis_id(self, name: str, pos: Column) -> Column:
        """The id on an axis of a position."""
        i = self.axis(name)
        return F.pmod(F.floor(pos / F.lit(self.stride(i))), F.lit(self.axes[i].length)).cast("int")

    def with_ids(self, df: DataFrame) -> DataFrame:
        return df.withColumns({a.name: self.axis_id(a.name, F.col("pos")) for a in self.axes})


def addressed(df: DataFrame, block_len: int = BLOCK) -> DataFrame:
    """Adds block_id to rows with pos."""
    if block_len > MOST_BLOCK:
        raise ValueError(f"a block holds at most {MOST_BLOCK} positions")
    return df.withColumn("block_id", F.floor(F.col("pos") / F.lit(block_len)).cast("long"))


def bit(block_len: int) -> Column:
    return F.pmod(F.col("pos"), F.lit(block_len)).cast("long")
