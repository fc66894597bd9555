"""Costs of reading: formulas over counts, choices per query and block, parameters, and their training."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsubset.model.grid import Grid

#: Unit times of two platforms that differ in block loading only.
FIXED = {"prepare": 1.0, "locate": 4.0, "load_block": 100.0, "element": 0.01, "filter": 0.002, "segmenting": 2.0}
FAST_DISK = FIXED | {"load_block": 60.0}
BUCKETS = 10


#: Classes of reads: a whole variable and a block are large, so preparing and locating hardly count; a point is not.
READS = {"variable": ("load_block",), "block": ("prepare", "locate", "load_block"), "point": ("prepare", "locate", "element")}


def read_class(elements: Column, block_len: int, total: int) -> Column:
    """Which class a read of so many adjacent elements belongs to."""
    return F.when(elements >= total, "variable").when(elements >= block_len, "block").otherwise("point")


def break_even_gap(p: dict = FIXED) -> int:
    """Misses between two segments that cost as much as a further read."""
    return int((p["prepare"] + p["locate"]) / p["element"])


def filter_cost(blocks: Column, fs: Column, p: dict = FIXED) -> Column:
    """Read blocks, then move the rarer bit's elements."""
    return blocks * F.lit(p["prepare"] + p["locate"] + p["load_block"]) + fs * F.lit(p["filter"])


def rarer(hits: Column, n: Column) -> Column:
    return F.least(hits, n - hits)


def point_cost(hits: Column, p: dict = FIXED) -> Column:
    return hits * F.lit(p["prepare"] + p["locate"] + p["element"])


def segment_cost(segments: Column, hits: Column, p: dict = FIXED) -> Column:
    return F.lit(p["segmenting"]) + segments * F.lit(p["prepare"] + p["locate"]) + hits * F.lit(p["element"])


def filter_value(blocks: int, fs: int, p: dict) -> float:
    return blocks * (p["prepare"] + p["locate"] + p["load_block"]) + fs * p["filter"]


def segment_value(segments: int, hits: int, p: dict) -> float:
    return p["segmenting"] + segments * (p["prepare"] + p["locate"]) + hits * p["element"]


def query_counts(rb: DataFrame, segs: DataFrame, block_len: int) -> DataFrame:
    """One row: hits, segments, touched blocks, and the rarer bit's count in them."""
    h = rb.agg(F.coalesce(F.sum("n_ones"), F.lit(0)).cast("long").alias("hits"), F.count("*").alias("blocks"), F.coalesce(F.sum(F.least("n_ones", F.lit(block_len) - F.col("n_ones"))), F.lit(0)).cast("long").alias("fs"))
    return h.join(segs.agg(F.count("*").alias("segments")))


def block_counts(rb: DataFrame, segs: DataFrame, grid: Grid) -> DataFrame:
    """block_id, n (cells), hits, segments of touched blocks."""
    s = segs.groupBy("block_id").agg(F.count("*").alias("segments"))
    n = F.least(F.lit(grid.block_len), F.lit(grid.size) - F.col("block_id") * grid.block_len).cast("long")
    return rb.join(s, "block_id").select("block_id", n.alias("n"), F.col("n_ones").cast("long").alias("hits"), "segments")


def block_choice(counts: DataFrame, p: dict = FIXED) -> DataFrame:
    """Adds cost_filter, cost_segments and choice. The time of segmenting is shared by the query's blocks and left out."""
    one = F.lit(1)
    c = counts.withColumns({"cost_filter": filter_cost(one, rarer(F.col("hits"), F.col("n")), p), "cost_segments": segment_cost(F.col("segments"), F.col("hits"), p | {"segmenting": 0.0})})
    return c.withColumn("choice", F.when(F.col("hits") == 0, "skip").when(F.col("cost_filter") < F.col("cost_segments"), "filter").otherwise("segments"))


def bucket(hits: Column, n: Column) -> Column:
    return F.least(F.lit(BUCKETS - 1), F.floor(hits * 10 / n)).cast("int")


def fit_filter(log: DataFrame) -> DataFrame:
    """One row: seconds per block and per filtered element, from log rows (blocks, fs, seconds) by normal equations."""
    s = log.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"{a}_{b}") for a, b in (("blocks", "blocks"), ("blocks", "fs"), ("fs", "fs"), ("blocks", "seconds"), ("fs", "seconds"))], F.count("*").alias("n_obs"))
    det = F.col("blocks_blocks") * F.col("fs_fs") - F.col("blocks_fs") * F.col("blocks_fs")
    x = (F.col("blocks_seconds") * F.col("fs_fs") - F.col("fs_seconds") * F.col("blocks_fs")) / F.nullif(det, F.lit(0.0))
    y = (F.col("fs_seconds") * F.col("blocks_blocks") - F.col("blocks_seconds") * F.col("blocks_fs")) / F.nullif(det, F.lit(0.0))
    return s.select(x.alias("per_block"), y.alias("per_element"), "n_obs")


def fit_direct(log: DataFrame, width: int = 10) -> DataFrame:
    """pct_bucket, per_segment (prepare and locate), per_element, n_obs from rows (hits, n, segments, seconds less segmenting).

    Where the mean segment length is constant inside a bucket the equations are singular; the element time is then pooled over all buckets.
    """
    b = F.least(F.lit(100 // width - 1), F.floor(F.col("hits") * 100 / F.col("n") / width)).cast("int")
    rows = log.withColumn("pct_bucket", b).withColumns({c: F.col(c).cast("double") for c in ("segments", "hits")})
    sums = [F.sum(F.col(x) * F.col(y)).alias(k) for k, x, y in (("ss", "segments", "segments"), ("sh", "segments", "hits"), ("hh", "hits", "hits"), ("st", "segments", "seconds"), ("ht", "hits", "seconds"))]
    per, pool = rows.groupBy("pct_bucket").agg(*sums, F.count("*").alias("n_obs")), rows.agg(*sums).select(*[F.col(c).alias(f"p_{c}") for c in ("ss", "sh", "hh", "st", "ht")])
    j = per.join(F.broadcast(pool))
    det, pdet = F.col("ss") * F.col("hh") - F.col("sh") ** 2, F.col("p_ss") * F.col("p_hh") - F.col("p_sh") ** 2
    pooled = (F.col("p_ht") * F.col("p_ss") - F.col("p_st") * F.col("p_sh")) / F.nullif(pdet, F.lit(0.0))
    singular = det <= F.lit(1e-9) * F.col("ss") * F.col("hh")
    elem = F.when(singular, pooled).otherwise((F.col("ht") * F.col("ss") - F.col("st") * F.col("sh")) / F.nullif(det, F.lit(0.0)))
    j = j.withColumn("per_element", elem)
    return j.select("pct_bucket", ((F.col("st") - F.col("per_element") * F.col("sh")) / F.col("ss")).alias("per_segment"), "per_element", "n_obs")


def borrowed(fitted: DataFrame, spark) -> DataFrame:
    """All buckets; an empty one takes the parameters of the nearest trained one, the lower first."""
    every = spark.range(BUCKETS).select(F.col("id").cast("int").alias("want"))
    j = every.join(F.broadcast(fitted))
    best = F.min_by(F.struct("pct_bucket", "per_segment", "per_element"), F.struct(F.abs(F.col("want") - F.col("pct_bucket")), "pct_bucket")).alias("x")
    return j.groupBy("want").agg(best).select(F.col("want").alias("pct_bucket"), F.col("x.pct_bucket").alias("from_bucket"), "x.per_segment", "x.per_element")


class Online:
    """Running means per bucket until all parameters change by less than ``eps`` in ``rounds`` successive updates; each update is a new version."""

    def __init__(self, eps: float = 0.01, rounds: int = 3):
        self.eps, self.rounds, self.calm, self.version = eps, rounds, 0, 0
        self.mean: dict[int, tuple[int, float]] = {}
        self.versions: list[tuple[int, int, int, float]] = []

    def update(self, bucket_: int, observed: float) -> bool:
        n, old = self.mean.get(bucket_, (0, 0.0))
        new = old + (observed - old) / (n + 1)
        self.mean[bucket_] = (n + 1, new)
        self.version += 1
        self.versions.append((self.version, bucket_, n + 1, new))
        self.calm = self.calm + 1 if n and abs(new - old) < self.eps * abs(old) else 0
        return self.stable

    @property
    def stable(self) -> bool:
        return self.calm >= self.rounds
