"""Operators around subsetting: joins Spark lacks, and relational queries over the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, point: str, lo: str, hi: str, cell: int) -> DataFrame:
    """Points inside spans (ends included): spans are cut at cell borders, so that the join is an equi-join by cell."""
    p = points.withColumn("__cell", F.floor(F.col(point) / cell))
    s = spans.withColumn("__cell", F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor(F.col(hi) / cell))))
    return p.join(s, "__cell").where((F.col(point) >= F.col(lo)) & (F.col(point) <= F.col(hi))).drop("__cell")


def overlap_join(a: DataFrame, b: DataFrame, a_ends: tuple[str, str], b_ends: tuple[str, str], cell: int) -> DataFrame:
    """Overlaps (lo, hi) of spans with their pair, each pair once: in the cell where the overlap begins."""
    x = a.withColumn("__cell", F.explode(F.sequence(F.floor(F.col(a_ends[0]) / cell), F.floor(F.col(a_ends[1]) / cell))))
    y = b.withColumn("__cell", F.explode(F.sequence(F.floor(F.col(b_ends[0]) / cell), F.floor(F.col(b_ends[1]) / cell))))
    lo, hi = F.greatest(a_ends[0], b_ends[0]), F.least(a_ends[1], b_ends[1])
    j = x.join(y, "__cell").withColumns({"lo": lo, "hi": hi})
    return j.where((F.col("lo") <= F.col("hi")) & (F.floor(F.col("lo") / cell) == F.col("__cell"))).drop("__cell")


def asof_join(left: DataFrame, right: DataFrame, left_time: str, right_time: str, by: str, value: str, name: str) -> DataFrame:
    """Adds the last ``value`` of ``right`` at or before each left row's time, per ``by``: one union and one ordered window."""
    cols = left.columns
    l_ = left.select(*cols, F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"))
    r = right.select(*[(F.col(by) if c == by else F.lit(None).cast(t)).alias(c) for c, t in left.select(*cols).dtypes], F.col(right_time).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    w = W.partitionBy(by).orderBy("__t", "__side").rowsBetween(W.unboundedPreceding, 0)
    return l_.unionByName(r).withColumn(name, F.last("__v", ignorenulls=True).over(w)).where("__side = 1").select(*cols, name)


def flattened(df: DataFrame, column: str) -> DataFrame:
    """A struct's fields as columns."""
    return df.select(*[c for c in df.columns if c != column], f"{column}.*")


def bucketed(value: Column, lo: float, hi: float, n: int) -> Column:
    """Number of the equal-width bucket of a value, 1 to n, 0 and n + 1 outside."""
    return F.width_bucket(value, F.lit(lo), F.lit(hi), F.lit(n))
