"""Measured runs: requests are evaluated and read by every route, and the seconds go to a log; nothing here is modelled, so nothing has an SQL twin.

One log per application and folder: ``PER_CLASS`` requests of each class of the mixed workload on one grid. Odd requests train the cost model,
even ones validate its choice.
"""

from __future__ import annotations

import time
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset import access, cost, transfer
from gridsubset.bench.model_queries import pct_class
from gridsubset.bench.workload import GRIDS, requests
from gridsubset.index.evaluate import evaluate, value_bits
from gridsubset.query.ast import And, Dim, Value
from gridsubset.store import opened
from gridsubset.tables import checkpoint_dir

PER_CLASS = 2
ROUTES = {
    "points": access.points, "segments": lambda st, rb: access.segments(st, access.segments_of(st, rb)),
    "filter": access.filter_blocks, "hybrid": lambda st, rb: access.hybrid(st, rb)[1],
}
COLUMNS = "query_id long, method string, hits long, n long, segments long, blocks long, fs long, index_s double, read_s double"


def seconds(job) -> float:
    t = time.perf_counter()
    job()
    return time.perf_counter() - t


def emptied(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def tree(st, r):
    """A request as a predicate."""
    return And((Dim(st.grid.axes[0].name, r.lo, r.hi), *[Value(v, a, b) for v, a, b in r.ranges]))


def measure(st, asked: list, routes: dict = ROUTES) -> list[tuple]:
    """Log rows: every request evaluated once, then read by every route and by a scan of everything."""
    emptied(access.points(st, access.held(evaluate(st, tree(st, asked[0])))))  # the first run starts workers and fills caches
    rows = []
    for r in asked:
        t = time.perf_counter()
        rb = access.held(evaluate(st, tree(st, r)))
        index_s = time.perf_counter() - t
        c = cost.query_counts(rb, access.held(access.segments_of(st, rb)), st.grid.block_len).first()
        known = (c.hits, st.grid.size, c.segments, c.blocks, c.fs, index_s)
        for name, route in routes.items():
            rows.append((r.query_id, name, *known, seconds(lambda route=route, rb=rb: emptied(route(st, rb)))))
        rows.append((r.query_id, "whole", *known[:5], 0.0, seconds(lambda: emptied(st.cells))))
    return rows


_logs: dict[tuple[str, str], str] = {}


def timed_log(spark: SparkSession, sf: str, grid: str = "rows_mid") -> DataFrame:
    """COLUMNS of the runs; measured on first use in an application and kept in the shared folder."""
    key = (spark.sparkContext.applicationId, sf)
    if key not in _logs:
        var, second, _ = GRIDS[grid]
        st = opened(spark, sf, grid)
        path = f"{checkpoint_dir(spark)}/logs/timed-{uuid.uuid4().hex}"
        spark.createDataFrame(measure(st, requests(st, var, second, 6 * PER_CLASS)), COLUMNS).write.parquet(path)  # a row per request and method
        _logs[key] = path
    return spark.read.parquet(_logs[key])


def timed_routes(spark: SparkSession, sf: str) -> DataFrame:
    """Mean seconds of index work and of reading per class and method."""
    log = timed_log(spark, sf).withColumn("class", pct_class(F.col("hits") * 100 / F.col("n")))
    return log.groupBy("class", "method").agg(F.count("*").alias("queries"), F.avg("index_s").alias("index_s"), F.avg("read_s").alias("read_s"))


def timed_speedup(spark: SparkSession, sf: str, streams: float = 2.0) -> DataFrame:
    """Whole file over subset per class and link: measured reading and index work, and sending at the links' rates."""
    log = timed_log(spark, sf).join(F.broadcast(transfer.links(spark)))
    bytes_ = F.when(F.col("method") == "whole", F.col("n")).otherwise(F.col("hits")) * 8.0
    total = F.col("index_s") + F.col("read_s") + transfer.link_time(bytes_, F.col("mbit_s"), F.col("rtt_ms"), F.lit(streams))
    t = log.withColumns({"total": total, "class": pct_class(F.col("hits") * 100 / F.col("n"))})
    pair = t.groupBy("link", "class", "query_id").agg(F.max(F.when(F.col("method") == "whole", F.col("total"))).alias("whole"), F.max(F.when(F.col("method") == "segments", F.col("total"))).alias("ours"))
    return pair.groupBy("link", "class").agg(F.min(F.col("whole") / F.col("ours")).alias("least"), F.max(F.col("whole") / F.col("ours")).alias("most"))


def _pairs(spark: SparkSession, sf: str) -> DataFrame:
    """query_id, counts and measured seconds of the two pure routes."""
    one = lambda m: F.max(F.when(F.col("method") == m, F.col("read_s"))).alias(f"{m}_s")
    return timed_log(spark, sf).groupBy("query_id", "hits", "n", "segments", "blocks", "fs").agg(one("segments"), one("filter"), one("hybrid"))


def timed_fit(spark: SparkSession, sf: str) -> DataFrame:
    """Unit times fitted to the measured reads of the training requests: seconds per read call, per segment, hit, block and filtered element."""
    train = _pairs(spark, sf).where("query_id % 2 = 1")
    x = lambda c: F.col(c).cast("double")
    return train.agg(
        F.regr_intercept("segments_s", x("hits")).alias("segments_call"), F.regr_slope("segments_s", x("hits")).alias("segments_hit"),
        F.regr_intercept("filter_s", x("blocks")).alias("filter_call"), F.regr_slope("filter_s", x("blocks")).alias("filter_block"), F.count("*").alias("n_obs"),
    )


def timed_choice(spark: SparkSession, sf: str) -> DataFrame:
    """On the other requests: share of right choices of the fitted model, and how much slower its choices are than the best, at most and together."""
    j = _pairs(spark, sf).where("query_id % 2 = 0").join(F.broadcast(timed_fit(spark, sf)))
    says = F.col("segments_call") + F.col("segments_hit") * F.col("hits") <= F.col("filter_call") + F.col("filter_block") * F.col("blocks")
    j = j.withColumns({"best_s": F.least("segments_s", "filter_s"), "chosen_s": F.when(says, F.col("segments_s")).otherwise(F.col("filter_s"))})
    return j.agg(F.count("*").alias("queries"), F.avg((F.col("chosen_s") == F.col("best_s")).cast("double")).alias("accuracy"), F.max(F.col("chosen_s") / F.col("best_s") - 1).alias("most_regret"), (F.sum("chosen_s") / F.sum("best_s") - 1).alias("regret"), (F.sum("hybrid_s") / F.sum("best_s") - 1).alias("hybrid_regret"))


def index_seconds(st, var: str, tasks: tuple[int, ...] = (1, 2, 4, 6), rounds: int = 2) -> list[tuple[int, float]]:
    """Seconds to load and combine low-level vectors of a variable with so many tasks, the best of some rounds; no cell is read."""
    edges, out = st.bins[var].edges, []
    asked = Value(var, edges[1], edges[-2], True, False)
    for p in tasks:
        own = replace(st, index=st.index.coalesce(p))
        out.append((p, min(seconds(lambda own=own: emptied(value_bits(own, asked, multilevel=False))) for _ in range(rounds))))
    return out


def timed_index_scaling(spark: SparkSession, sf: str) -> DataFrame:
    """processes, seconds and speed-up over one of the index operation."""
    from gridsubset.bench.measures import index_scaling

    made = index_seconds(opened(spark, sf, "rows_mid"), "l_extendedprice")
    return index_scaling(spark.createDataFrame(made, "processes int, seconds double"))


def timed_streams(spark: SparkSession, sf: str, link: tuple[str, float, float] = transfer.LINKS[1], parts: int = 1) -> DataFrame:
    """Seconds to deliver one result over an emulated link: read first and then sent (0 streams), and in 1 to 5 streams that read and send side by side.

    A stream sends at a window per round trip at most, and all together at what is usable of the link; what is measured is reading, sending and their overlap.
    """
    st = opened(spark, sf, "rows_mid")
    rb = access.held(evaluate(st, Value("l_extendedprice", 20_000, 50_000)))
    usable, window = link[1] * 1e6 / 8 * transfer.USABLE, transfer.WINDOW_BYTES / (link[2] / 1000)
    dest, out = f"{checkpoint_dir(spark)}/timed-{uuid.uuid4().hex}", []
    transfer.deliver(st, rb, 1, f"{dest}/first")
    for k in range(6):
        pace = min(window, usable / max(k, 1))
        out.append((k, pace, seconds(lambda k=k, pace=pace: transfer.deliver(st, rb, max(k, 1), f"{dest}/{k}", parts, k > 0, bytes_per_second=pace))))
    return spark.createDataFrame(out, "streams int, bytes_per_second double, seconds double")


QUERIES = {f.__name__: f for f in (timed_routes, timed_speedup, timed_fit, timed_choice, timed_index_scaling, timed_streams)}
ORACLES: dict[str, str] = {}
