"""Connected components of link tables by alternating large and small stars.

Links never leave the executors. A round points every node's larger neighbours at the smallest one, then its smaller ones;
it ends when the table repeats itself, judged by its row count and a sum of row hashes. Minima are
aggregated before they are shuffled; they are written
before they are joined, so that Spark can split the join of a node with very many links.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.tables import written


def _both(e: DataFrame) -> DataFrame:
    return e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(e.select(F.col("b").alias("u"), F.col("a").alias("v")))


def _state(e: DataFrame) -> tuple:
    h = F.xxhash64("a", "b")
    return tuple(e.agg(F.count("*"), F.sum((h % 1_000_003).cast("long")), F.sum((F.shiftright(h, 20) % 1_000_003).cast("long"))).first())


def components(links: DataFrame) -> DataFrame:
    """(id, root): each linked node with the smallest node it can reach, itself included. ``links``: columns a, b."""
    low, high = F.least("a", "b").cast("long").alias("a"), F.greatest("a", "b").cast("long").alias("b")
    e = written(links.where("a <> b").select(low, high).distinct())
    last = None
    while (now := _state(e)) != last:
        last = now
        near = _both(e)
        least = written(near.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")))
        large = near.join(least, "u").where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b")).where("a <> b").distinct()
        large = written(large)
        down = large.select(F.col("b").alias("u"), F.col("a").alias("v"))
        least = written(down.groupBy("u").agg(F.min("v").alias("m")))
        small = down.join(least, "u").select(F.col("m").alias("a"), F.col("v").alias("b")).where("a <> b").unionAll(least.select(F.col("m").alias("a"), F.col("u").alias("b")))
        e = written(small.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    return e.select(F.col("b").alias("id"), F.col("a").alias("root")).unionAll(e.select(F.col("a").alias("id"), F.col("a").alias("root")).distinct())
