"""Many requests over one grid in one pass: their vectors, end bins and ranges of positions are joined with the index and the cells by block."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.index.evaluate import vectors
from gridsubset.model.grid import bit

#: Requests of one pass; their vector lists are broadcast.
MOST_REQUESTS = 10_000


@dataclass(frozen=True)
class Request:
    """Positions lo..hi (a range of the outermost axis) and closed value ranges, all of which must hold."""

    query_id: int
    lo: int
    hi: int
    ranges: tuple[tuple[str, float, float], ...]


def evaluate_all(st, requests: list[Request]) -> DataFrame:
    """query_id, block_id, bm, n_ones of the blocks with hits of every request."""
    if len(requests) > MOST_REQUESTS:
        raise ValueError(f"at most {MOST_REQUESTS} requests at a time")
    asked, ends, spans, length = [], [], [], st.grid.block_len
    for r in requests:
        spans.append((r.query_id, r.lo, r.hi, len(r.ranges)))
        for var, lo, hi in r.ranges:
            whole, part = st.bins[var].probe(lo, hi)
            asked += [(r.query_id, var, level, b) for level, b in vectors(whole, st.bins[var].count)]
            ends += [(r.query_id, var, b, float(lo), float(hi)) for b in part]
    spark = st.spark
    span = spark.createDataFrame(spans, "query_id long, lo long, hi long, n_ranges int")
    within = F.broadcast(span.select("query_id", F.floor(F.col("lo") / length).alias("b_lo"), F.floor(F.col("hi") / length).alias("b_hi")))
    near = F.col("block_id").between(F.col("b_lo"), F.col("b_hi"))
    wanted = F.broadcast(spark.createDataFrame(asked, "query_id long, variable string, level int, bin_id int"))
    found = st.index.join(wanted, ["variable", "level", "bin_id"]).join(within, "query_id").where(near).select("query_id", "variable", "block_id", "bm")
    for var in sorted({e[1] for e in ends}):
        own = F.broadcast(spark.createDataFrame([(q, b, lo, hi) for q, v, b, lo, hi in ends if v == var], "query_id long, bin_id int, v_lo double, v_hi double"))
        cells = st.cells.where(F.col(var).isNotNull()).select("block_id", "pos", F.col(var).alias("v"), st.bins[var].of(F.col(var)).alias("bin_id"))
        hit = cells.join(own, "bin_id").where(F.col("v").between(F.col("v_lo"), F.col("v_hi"))).join(within, "query_id").where(near)
        found = found.unionByName(hit.groupBy("query_id", F.lit(var).alias("variable"), "block_id").agg(F.bitmap_construct_agg(bit(length)).alias("bm")))
    one = found.groupBy("query_id", "variable", "block_id").agg(F.substring(F.bitmap_or_agg("bm"), 1, -(-length // 8)).alias("bm")).select("query_id", "block_id", "bm")
    # Only the two blocks at the ends of a range of positions need a mask; those between are inside as a whole.
    border = F.explode(F.array_distinct(F.array(F.floor(F.col("lo") / length), F.floor(F.col("hi") / length)))).alias("block_id")
    border = span.select("query_id", "lo", "hi", border)
    first = F.col("block_id") * length
    bits = F.sequence(F.greatest(F.col("lo") - first, F.lit(0)), F.least(F.col("hi") - first, F.lit(length - 1).cast("long")))
    masks = border.select("query_id", "block_id", F.explode(bits).alias("bit")).groupBy("query_id", "block_id").agg(F.bitmap_construct_agg("bit").alias("bm"))
    both = one.unionByName(masks).groupBy("query_id", "block_id").agg(F.substring(F.bitmap_and_agg("bm"), 1, -(-length // 8)).alias("bm"), F.count("*").alias("k"))
    ends_here = F.col("block_id").isin(F.floor(F.col("lo") / length), F.floor(F.col("hi") / length)).cast("int")
    full = both.join(F.broadcast(span), "query_id").where(F.col("k") == F.col("n_ranges") + ends_here)
    return full.select("query_id", "block_id", "bm", F.bitmap_count("bm").alias("n_ones")).where("n_ones > 0")


def run_counts(rb: DataFrame) -> DataFrame:
    """Adds n_runs, the runs of set bits inside each block, without a row per run."""
    from gridsubset.session import ship

    ship(rb.sparkSession)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = []
            for x in b.column("bm").to_pylist():
                on = np.unpackbits(np.frombuffer(x, np.uint8), bitorder="little")
                n.append(int(on[0]) + int(((on[1:] == 1) & (on[:-1] == 0)).sum()))
            yield pa.RecordBatch.from_arrays([b.column("query_id"), b.column("block_id"), b.column("n_ones"), pa.array(n, pa.int64())], ["query_id", "block_id", "n_ones", "n_runs"])

    return rb.select("query_id", "block_id", "n_ones", "bm").mapInArrow(emit, "query_id long, block_id long, n_ones long, n_runs long")


def counters(st, requests: list[Request]) -> DataFrame:
    """query_id, hits, n, segments, blocks, fs of every request with hits: what the cost model needs, before any cell of a result is read."""
    c = run_counts(evaluate_all(st, requests))
    inside = F.least(F.lit(st.grid.block_len), F.lit(st.grid.size) - F.col("block_id") * st.grid.block_len)
    one = c.groupBy("query_id").agg(F.sum("n_ones").alias("hits"), F.sum("n_runs").alias("segments"), F.count("*").alias("blocks"), F.sum(F.least("n_ones", inside - F.col("n_ones"))).alias("fs"))
    return one.select("query_id", "hits", F.lit(st.grid.size).cast("long").alias("n"), "segments", "blocks", "fs")
