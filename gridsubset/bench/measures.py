"""Measures over a log of queries and over results.

The log has a row per query and method: query_id, method, hits, n, segments, blocks, streams, index_s, read_s, send_s.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.bench.model_queries import pct_class


def query_time(log: DataFrame) -> DataFrame:
    """Seconds of index operations, segmenting and partitioning: no reading, no sending."""
    return log.groupBy("method").agg(F.sum("index_s").alias("seconds"))


def subset_transfer_time(log: DataFrame) -> DataFrame:
    return log.where("method <> 'whole'").groupBy("method").agg(F.sum(F.col("read_s") + F.col("send_s")).alias("seconds"))


def read_transfer_time(log: DataFrame) -> DataFrame:
    return log.where("method = 'whole'").groupBy("method").agg(F.sum(F.col("read_s") + F.col("send_s")).alias("seconds"))


def subset_time(log: DataFrame) -> DataFrame:
    """Reading alone."""
    return log.groupBy("method").agg(F.sum("read_s").alias("seconds"))


def by_class(log: DataFrame) -> DataFrame:
    return log.withColumn("class", pct_class(F.col("hits") * 100 / F.col("n")))


def speedup(log: DataFrame, baseline: str, ours: str) -> DataFrame:
    """Least and most of baseline time over ours per class."""
    total = F.col("index_s") + F.col("read_s") + F.col("send_s")
    of = lambda m, name: by_class(log).where(F.col("method") == m).select("query_id", "class", total.alias(name))
    r = of(baseline, "a").join(of(ours, "b").drop("class"), "query_id").withColumn("r", F.col("a") / F.col("b"))
    return r.groupBy("class").agg(F.min("r").alias("least"), F.max("r").alias("most"))


def pct_classes(log: DataFrame) -> DataFrame:
    return by_class(log).groupBy("class").agg(F.countDistinct("query_id").alias("queries"))


def mean_segment(log: DataFrame) -> DataFrame:
    return log.agg((F.sum("hits") / F.sum("segments")).alias("mean_len"))


def reads(log: DataFrame) -> DataFrame:
    """Reads by points and by segments."""
    return log.agg(F.sum("hits").alias("points"), F.sum("segments").alias("segments"))


def crossover(log: DataFrame, a: str = "segments", b: str = "filter") -> DataFrame:
    """The smallest percentage at which method b is cheaper than a."""
    of = lambda m, name: log.where(F.col("method") == m).select("query_id", (F.col("hits") * 100 / F.col("n")).alias("pct"), F.col("read_s").alias(name))
    return of(a, "a").join(of(b, "b").drop("pct"), "query_id").agg(F.min(F.when(F.col("b") < F.col("a"), F.col("pct"))).alias("pct"))


def _chosen(log: DataFrame, hybrid: str, pure: tuple[str, ...]) -> DataFrame:
    best = log.where(F.col("method").isin(*pure)).groupBy("query_id").agg(F.min("read_s").alias("best_s"), F.min_by("method", "read_s").alias("best"))
    return log.where(F.col("method") == hybrid).select("query_id", "hits", "n", "read_s", "choice").join(best, "query_id")


def choice_accuracy(log: DataFrame, hybrid: str = "hybrid", pure: tuple[str, ...] = ("segments", "filter")) -> DataFrame:
    """Share of right choices, and the percentages between which wrong ones lie."""
    c = _chosen(log, hybrid, pure).withColumn("wrong", F.col("choice") != F.col("best"))
    pct = F.when(F.col("wrong"), F.col("hits") * 100 / F.col("n"))
    return c.agg(F.avg((~F.col("wrong")).cast("double")).alias("accuracy"), F.min(pct).alias("wrong_from"), F.max(pct).alias("wrong_to"))


def regret(log: DataFrame, hybrid: str = "hybrid", pure: tuple[str, ...] = ("segments", "filter")) -> DataFrame:
    r = F.col("read_s") / F.col("best_s") - 1
    return _chosen(log, hybrid, pure).agg(F.max(r).alias("most"), F.percentile(r, F.lit(0.95)).alias("p95"))


def bandwidth_use(log: DataFrame, mbit_s: float, width: int = 8) -> DataFrame:
    return log.groupBy("streams").agg((F.sum(F.col("hits") * width * 8 / 1e6) / F.sum("send_s") / mbit_s).alias("share"))


def imbalance(streams: DataFrame) -> DataFrame:
    """Largest over mean hits of streams (stream_id, hits)."""
    return streams.agg((F.max("hits") / F.avg("hits")).alias("imbalance"))


def index_scaling(times: DataFrame) -> DataFrame:
    """processes, seconds, speed-up over one."""
    one = times.where("processes = 1").agg(F.min("seconds").alias("one"))
    return times.join(F.broadcast(one)).select("processes", "seconds", (F.col("one") / F.col("seconds")).alias("speedup"))


def index_size(index: DataFrame) -> DataFrame:
    return index.groupBy("variable", "level").agg(F.count("*").alias("vectors"), F.sum(F.length("bm")).alias("bytes"))


def io_counters(log: DataFrame, width: int = 8) -> DataFrame:
    """Deterministic stand-ins for time per method: bytes, prepares, locates, blocks loaded, elements filtered."""
    m = F.col("method")
    prep = F.when(m == "points", F.col("hits")).when(m == "segments", F.col("segments")).when(m == "whole", F.lit(1)).otherwise(F.col("blocks"))
    bytes_ = F.when(m.isin("points", "segments"), F.col("hits") * width).otherwise(F.col("n") * width)
    return log.groupBy("method").agg(
        F.sum(bytes_).alias("bytes"), F.sum(prep).alias("prepares"), F.sum(prep).alias("locates"),
        F.sum(F.when(m == "filter", F.col("blocks")).otherwise(0)).alias("blocks_loaded"), F.sum(F.when(m == "filter", F.least("hits", F.col("n") - F.col("hits"))).otherwise(0)).alias("elements_filtered"),
    )


def exactness(ours: DataFrame, direct: DataFrame) -> DataFrame:
    """Rows missing and rows too many."""
    return direct.exceptAll(ours).agg(F.count("*").alias("missing")).join(ours.exceptAll(direct).agg(F.count("*").alias("extra")))
