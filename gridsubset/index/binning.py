"""Bins of a variable: half-open intervals between ascending edges, the last one closed; null and NaN go to bin -1."""

from __future__ import annotations

import bisect
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_BINS = 4096


@dataclass(frozen=True)
class Bins:
    """``edges[i] <= v < edges[i + 1]`` is bin i. Distinct bins have one value each, their edges are the values."""

    edges: tuple[float, ...]
    distinct: bool = False

    @property
    def count(self) -> int:
        return len(self.edges) if self.distinct else max(len(self.edges) - 1, 0)

    def lo(self, i: int) -> float:
        return self.edges[i]

    def hi(self, i: int) -> float:
        return self.edges[i] if self.distinct else self.edges[i + 1]

    def of(self, value: Column) -> Column:
        """The bin number, by a search tree of comparisons; values beyond the edges go to the first or last bin."""

        def tree(a: int, z: int) -> Column:
            if z - a == 1:
                return F.lit(a)
            mid = (a + z) // 2
            return F.when(value >= F.lit(self.edges[mid]), tree(mid, z)).otherwise(tree(a, mid))

        return F.when(value.isNull() | F.isnan(value), F.lit(-1)).otherwise(tree(0, max(self.count, 1))).cast("int")

    def place(self, v: float) -> int:
        return min(max(bisect.bisect_right(self.edges, v) - 1, 0), self.count - 1)

    def probe(self, lo: float, hi: float, lo_in: bool = True, hi_in: bool = True) -> tuple[list[int], list[int]]:
        """(bins that lie inside the range, bins that need a look at the values)."""
        if not self.count or lo > hi or (lo == hi and not (lo_in and hi_in)):
            return [], []
        a, z = self.place(lo), self.place(hi)
        whole, part = [], []
        for i in range(a, z + 1):
            if self.distinct:
                v = self.edges[i]
                if (lo < v or (lo_in and lo == v)) and (v < hi or (hi_in and v == hi)):
                    whole.append(i)
                continue
            if i and hi == self.lo(i) and not hi_in:
                continue  # no value of this bin is below its edge
            low_fits = (lo < self.lo(i) or (lo_in and lo == self.lo(i))) and (i > 0 or lo == -math.inf or lo <= self.lo(0))
            last = i == self.count - 1
            high_fits = hi > self.hi(i) or (hi == self.hi(i) and (hi_in or not last))
            (whole if low_fits and high_fits else part).append(i)
        return whole, part

    def table(self, spark) -> DataFrame:
        return spark.createDataFrame([(i, float(self.lo(i)), float(self.hi(i))) for i in range(self.count)], "bin_id int, lo double, hi double")


def distinct(cells: DataFrame, var: str) -> Bins:
    """One bin per value; for variables of at most MOST_BINS values."""
    found = [r[0] for r in cells.where(F.col(var).isNotNull() & ~F.isnan(var)).select(var).distinct().limit(MOST_BINS + 1).collect()]
    if len(found) > MOST_BINS:
        raise ValueError(f"{var} has more than {MOST_BINS} values")
    return Bins(tuple(sorted(float(v) for v in found)), True)


def _span(cells: DataFrame, var: str) -> tuple[float, float]:
    lo, hi = cells.where(~F.isnan(var)).agg(F.min(var), F.max(var)).first()
    return (0.0, 1.0) if lo is None else (float(lo), float(hi))


def equal_width(cells: DataFrame, var: str, m: int) -> Bins:
    lo, hi = _span(cells, var)
    step = (hi - lo) / m or 1.0
    return Bins((*[lo + step * i for i in range(m)], max(hi, lo + step)))


def equal_depth(cells: DataFrame, var: str, m: int, exact: bool = False) -> Bins:
    """Quantile edges from one pass of a mergeable sketch; equal neighbours become one edge."""
    how = F.percentile if exact else lambda c, q: F.percentile_approx(c, q, 10_000)
    qs = [i / m for i in range(m + 1)]
    found = cells.where(~F.isnan(var)).agg(how(F.col(var), F.array(*[F.lit(q) for q in qs]) if exact else qs)).first()[0]
    edges = sorted({float(v) for v in found or (0.0, 1.0)})
    return Bins(tuple(edges) if len(edges) > 1 else (edges[0], edges[0] + 1.0))


def explicit(edges: list[float]) -> Bins:
    return Bins(tuple(sorted(float(e) for e in edges)))


def digits(cells: DataFrame, var: str, places: int) -> Bins:
    """Edges at numbers of ``places`` decimal places."""
    lo, hi = _span(cells, var)
    scale = 10.0**places
    a, z = math.floor(lo * scale), math.floor(hi * scale) + 1
    if z - a > MOST_BINS:
        raise ValueError(f"{places} places give more than {MOST_BINS} bins")
    return Bins(tuple(i / scale for i in range(a, z + 1)))
