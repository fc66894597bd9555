"""Positions for rows that have an order but no dense key, without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.tables import cut


def ranked(df: DataFrame, order: list[str], pos: str = "pos") -> DataFrame:
    """0-based positions by a total order: range partitions, numbers within each, and the sizes of those before.

    The range partitioning samples, so its result is fixed before the sizes are taken.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = cut(df.repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()))
    sizes = parts.groupBy("__part").agg(F.count("*").alias("__n"))
    before = sizes.select("__part", (F.sum("__n").over(W.orderBy("__part")) - F.col("__n")).alias("__before"))  # a row per partition
    inside = parts.withColumn("__i", F.row_number().over(W.partitionBy("__part").orderBy(*order)))
    return inside.join(F.broadcast(before), "__part").withColumn(pos, F.col("__before") + F.col("__i") - 1).drop("__part", "__i", "__before")


def prefix_sums(df: DataFrame, key: str, value: str, group: int = 4096, name: str = "before") -> DataFrame:
    """Adds the sum of ``value`` over smaller keys: sums of key groups first, then inside a group, so no window sees all rows.

    ``key`` is a number; a group holds ``group`` consecutive keys, and the window over group sums has a row per group.
    """
    g = df.withColumn("__g", F.floor(F.col(key) / F.lit(group)))
    sums = g.groupBy("__g").agg(F.sum(value).alias("__s"))
    outer = sums.select("__g", F.coalesce(F.sum("__s").over(W.orderBy("__g").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__b"))
    inner = W.partitionBy("__g").orderBy(key).rowsBetween(W.unboundedPreceding, -1)
    return g.join(outer, "__g").withColumn(name, F.col("__b") + F.coalesce(F.sum(value).over(inner), F.lit(0))).drop("__g", "__b")


def ranked_values(df: DataFrame, column: str, parts: list[int], whole: int) -> list[float]:
    """For every p of ``parts`` the least value that at least p / whole of the non-null rows do not exceed, exactly.

    Equal values are counted first; the counts are summed by ranges of values, so no task holds all of them. One value per part comes back.
    """
    counts = cut(df.where(F.col(column).isNotNull() & ~F.isnan(column)).groupBy(F.col(column).cast("double").alias("v")).agg(F.count("*").alias("c")))
    lo, hi, n = counts.agg(F.min("v"), F.max("v"), F.sum("c")).first()
    if n is None:
        return []
    upto = prefix_sums(counts, "v", "c", max((hi - lo) / 1024, 1e-9)).withColumn("upto", F.col("before") + F.col("c"))
    first = [F.min(F.when(F.col("upto") * whole >= F.lit(p).cast("long") * F.lit(n), F.col("v"))).alias(f"q{i}") for i, p in enumerate(parts)]
    return [float(v) for at in range(0, len(first), 256) for v in upto.agg(*first[at : at + 256]).first()]
