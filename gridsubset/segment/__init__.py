"""Runs of hits, their joining over block borders, and cuts into streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.index.codec import positions
from gridsubset.model.address import prefix_sums


def islands(pos: DataFrame, gap: int = 0) -> DataFrame:
    """block_id, seg_id, start, len, hits of runs of positions inside each block; ``gap`` misses between hits are bridged."""
    by = W.partitionBy("block_id").orderBy("pos")
    new = F.col("pos") - F.lag("pos").over(by) - 1
    marked = pos.withColumn("new", F.when(new.isNull() | (new > gap), 1).otherwise(0)).withColumn("seg_id", F.sum("new").over(by))
    return marked.groupBy("block_id", "seg_id").agg(F.min("pos").alias("start"), (F.max("pos") - F.min("pos") + 1).alias("len"), F.count("*").alias("hits"))


def merged(segments: DataFrame, block_len: int, gap: int = 0) -> DataFrame:
    """seg_id, start, len, hits with runs joined over block borders, also through whole blocks; no window sees all rows.

    A run opens unless the block before holds hits that end at most ``gap`` misses away; opened runs are numbered by a
    two-level prefix sum over start positions.
    """
    ends = segments.groupBy("block_id").agg(F.max(F.col("start") + F.col("len") - 1).alias("end")).select((F.col("block_id") + 1).alias("block_id"), "end")
    first = segments.groupBy("block_id").agg(F.min("start").alias("first"))
    touch = first.join(ends, "block_id").where(F.col("first") - F.col("end") - 1 <= gap).select(F.col("first").alias("start"), F.lit(0).alias("opens"))
    s = segments.select("start", "len", "hits").join(touch, "start", "left").withColumn("opens", F.coalesce("opens", F.lit(1)))
    s = prefix_sums(s, "start", "opens", block_len * 64).withColumn("seg_id", F.col("before") + F.col("opens"))
    return s.groupBy("seg_id").agg(F.min("start").alias("start"), (F.max(F.col("start") + F.col("len")) - F.min("start")).alias("len"), F.sum("hits").alias("hits"))


def split_even(spark, n: int, k: int) -> DataFrame:
    """stream_id, lo_pos, hi_pos of k ranges of equal size."""
    i = F.col("id")
    return spark.range(k).select(i.cast("int").alias("stream_id"), F.floor((i * n + (k - 1)) / k).cast("long").alias("lo_pos"), (F.floor(((i + 1) * n + (k - 1)) / k) - 1).cast("long").alias("hi_pos"))


def counted(rb: DataFrame) -> DataFrame:
    """First stage: block_id, n_ones of fixed intervals, each on its own."""
    return rb.select("block_id", F.col("n_ones").cast("long").alias("n_ones"))


def split_balanced(counts: DataFrame, k: int, block_len: int) -> DataFrame:
    """Second stage at interval grain: block_id, stream_id; each cut at the border whose prefix is nearest to i * hits / k, ties to the left."""
    p = prefix_sums(counts, "block_id", "n_ones").withColumn("upto", F.col("before") + F.col("n_ones"))
    total = counts.agg(F.sum("n_ones").alias("total"))
    cuts = p.join(F.broadcast(total)).select("block_id", "upto", "total", F.explode(F.sequence(F.lit(1), F.lit(max(k - 1, 1)))).alias("i"))
    cuts = cuts.withColumn("off", F.abs(F.col("upto") * k - F.col("i") * F.col("total")))
    best = cuts.groupBy("i").agg(F.min_by("block_id", F.struct("off", "block_id")).alias("last"))
    if k == 1:
        return p.select("block_id", "n_ones", F.lit(0).alias("stream_id"))
    ends = F.broadcast(best.agg(F.collect_list("last").alias("ends")))  # k - 1 borders
    return p.join(ends).select("block_id", "n_ones", F.size(F.filter("ends", lambda e: e < F.col("block_id"))).alias("stream_id"))


def ranked(pos: DataFrame, counts: DataFrame) -> DataFrame:
    """block_id, pos, rank (from 1) of every hit: the blocks' prefix sums and a number inside the block."""
    p = prefix_sums(counts, "block_id", "n_ones").select("block_id", "before")
    return pos.join(p, "block_id").select("block_id", "pos", (F.col("before") + F.row_number().over(W.partitionBy("block_id").orderBy("pos"))).alias("rank"))


def split_elements(pos: DataFrame, counts: DataFrame, k: int) -> DataFrame:
    """block_id, pos, rank, stream_id at element grain: sizes differ by one at most."""
    total = F.broadcast(counts.agg(F.sum("n_ones").alias("h")))
    return ranked(pos, counts).join(total).select("block_id", "pos", "rank", F.least(F.lit(k - 1), F.floor(F.col("rank") * k / (F.col("h") + 1))).cast("int").alias("stream_id"))


def element_cuts(rb: DataFrame, k: int, block_len: int, size: int) -> list[tuple[int, int, int]]:
    """(stream_id, lo_pos, hi_pos) of k ranges whose hits differ by one at most, that together cover all positions.

    The same cuts as ``split_elements`` without a number for every hit: prefix sums find the block of each border, and only these k - 1 blocks are looked into.
    """
    counts = counted(rb)
    p = prefix_sums(counts, "block_id", "n_ones")
    h = counts.agg(F.coalesce(F.sum("n_ones"), F.lit(0))).first()[0]
    first = rb.sparkSession.createDataFrame([(i, -(-i * (h + 1) // k)) for i in range(1, k)] or [(0, -1)], "stream_id int, rank long")
    inside = p.join(F.broadcast(first), (F.col("rank") > F.col("before")) & (F.col("rank") <= F.col("before") + F.col("n_ones"))).select("block_id", "stream_id", (F.col("rank") - F.col("before")).alias("nth"))
    at = positions(rb.join(F.broadcast(inside.select("block_id").distinct()), "block_id", "left_semi"), block_len)
    at = at.withColumn("nth", F.row_number().over(W.partitionBy("block_id").orderBy("pos")))
    found = {r.stream_id: r.pos for r in at.join(F.broadcast(inside), ["block_id", "nth"]).select("stream_id", "pos").collect()}  # k - 1 rows
    begins = [0]
    for i in range(1, k):
        begins.append(found.get(i, size if begins[-1] == size or i > h else begins[-1]))
    return [(i, b, (begins[i + 1] if i + 1 < k else size) - 1) for i, b in enumerate(begins)]
