"""Delivering a subset: streams, overlap of reading and sending, the link model, and baselines."""

from __future__ import annotations

import queue
import threading
from collections.abc import Callable, Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Name, Mbit/s and round trip in ms of three links.
LINKS = (("local", 1000.0, 0.17), ("campus", 200.0, 24.0), ("wide", 20.0, 60.0))
WINDOW_BYTES, USABLE = 327_680, 0.9


def links(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(LINKS), "link string, mbit_s double, rtt_ms double")


def rate(mbit: Column, rtt: Column, k: Column) -> Column:
    """Bytes a second of k streams. One stream takes at most a window per round trip of the usable bandwidth; each further one takes the same share of what is left."""
    usable = mbit * 1e6 / 8 * F.lit(USABLE)
    share = F.least(F.lit(1.0), F.lit(float(WINDOW_BYTES)) / (rtt / 1000) / usable)
    return usable * (1 - F.pow(1 - share, k))


def link_time(n_bytes: Column, mbit: Column, rtt: Column, k: Column) -> Column:
    return rtt / 1000 + n_bytes / rate(mbit, rtt, k)


def makespan(chunks: DataFrame, by: list[str], order: str) -> DataFrame:
    """by, sequential and overlapped seconds of chunks with read_s and send_s: sending starts with the first chunk read, the queue is unbounded.

    The last send ends at the largest, over chunks, of the reads up to it plus the sends from it on.
    """
    w = W.partitionBy(*by).orderBy(order)
    upto, rest = w.rowsBetween(W.unboundedPreceding, 0), w.rowsBetween(0, W.unboundedFollowing)
    t = chunks.withColumn("at", F.sum("read_s").over(upto) + F.sum("send_s").over(rest))
    return t.groupBy(*by).agg(F.sum(F.col("read_s") + F.col("send_s")).alias("sequential"), F.max("at").alias("overlapped"))


def bounded_makespan(read: list[float], send: list[float], size: int) -> float:
    """The same with a queue of ``size`` chunks: a read also waits until the chunk ``size`` before it is sent."""
    got, sent = 0.0, []
    for j, (r, s) in enumerate(zip(read, send, strict=True)):
        got = max(got, sent[j - size] if j >= size else 0.0) + r
        sent.append(max(got, sent[-1] if sent else 0.0) + s)
    return sent[-1] if sent else 0.0


def overlapped(chunks: Iterable, send: Callable, length: int = 4) -> int:
    """Reads in this thread and sends in another one through a bounded queue; gives the number of chunks."""
    q: queue.Queue = queue.Queue(length)
    end, failed, n = object(), [], 0

    def sender() -> None:
        while (c := q.get()) is not end:
            if not failed:
                try:
                    send(c)
                except Exception as e:  # noqa: BLE001
                    failed.append(e)

    t = threading.Thread(target=sender, daemon=True)
    t.start()
    try:
        for c in chunks:
            if failed:
                break
            q.put(c)
            n += 1
    finally:
        q.put(end)
        t.join()
    if failed:
        raise failed[0]
    return n


def sequential(chunks: Iterable, send: Callable) -> int:
    """Reads everything, then sends: the whole subset is held."""
    held = list(chunks)
    for c in held:
        send(c)
    return len(held)


def run(cells: DataFrame, cuts: list[tuple[int, int, int]], dest: str) -> DataFrame:
    """Writes k streams (stream_id, lo_pos, hi_pos) as the partitions of ``dest`` and gives what was written.

    Rows are dealt by ranges of the cut list, one partition a stream, in position order.
    """
    stream = F.lit(None)
    for i, lo, hi in cuts:
        stream = F.when(F.col("pos").between(lo, hi), F.lit(i)).otherwise(stream)
    out = cells.withColumn("stream_id", stream.cast("int")).where("stream_id is not null")
    out.repartitionByRange(max(len(cuts), 1), "stream_id").sortWithinPartitions("stream_id", "pos").write.mode("overwrite").partitionBy("stream_id").parquet(dest)
    return cells.sparkSession.read.parquet(dest)


def whole_file(st, k: int, dest: str) -> DataFrame:
    """The baseline: every element in k equal streams, to be filtered where it arrives."""
    from gridsubset.segment import split_even

    cuts = [(r.stream_id, r.lo_pos, r.hi_pos) for r in split_even(st.spark, st.grid.size, k).collect()]  # k rows
    return run(st.cells, cuts, dest)


def subset(st, rb: DataFrame, k: int, dest: str, access: str = "hybrid_blocks") -> DataFrame:
    """A result in k streams of equal hits, each read by an access route."""
    from gridsubset import access as routes
    from gridsubset.segment import element_cuts

    rb = routes.held(rb)
    ends = element_cuts(rb, k, st.grid.block_len, st.grid.size)
    return run(getattr(routes, access)(st, rb).drop("choice"), ends, dest)


def deliver(st, rb: DataFrame, k: int, dest: str, parts: int = 1, overlap: bool = True, queue_size: int = 4, bytes_per_second: float = 0, params: dict | None = None) -> str:
    """A result in k streams of equal hits, each in ``parts`` tasks, to Arrow files under ``dest``.

    Only result bits are shuffled, to the task that sends them. A task reads the blocks of its bits, each in the way that the cost model
    chooses, and sends chunk by chunk through a bounded queue, or with ``overlap`` off after everything is read. ``bytes_per_second`` slows every task's sending down, as a link would.
    """
    from gridsubset import access as routes
    from gridsubset import cost
    from gridsubset.segment import element_cuts
    from gridsubset.session import ship
    from gridsubset.sources.stream_sink import GridDelivery

    if st.slabs is None:
        raise ValueError(f"{st.grid.name} has gaps, so its cells have no offsets")
    ship(st.spark)
    st.spark.dataSource.register(GridDelivery)
    rb = routes.held(rb)
    chosen = cost.block_choice(cost.block_counts(rb, routes.segments_of(st, rb), st.grid), params or cost.FIXED).select("block_id", "choice")
    length = st.grid.block_len
    cuts = st.spark.createDataFrame(element_cuts(rb, k * parts, length, st.grid.size), "part int, lo long, hi long")
    spread = cuts.where("hi >= lo").select("part", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / length), F.floor(F.col("hi") / length))).alias("block_id"))
    bits = rb.select("block_id", "bm").join(spread, "block_id").join(chosen, "block_id")
    bits = bits.select("part", "block_id", "bm", "lo", "hi", "choice").repartitionById(k * parts, F.col("part")).sortWithinPartitions("block_id")
    columns = ["pos", *st.grid.variables]
    options = {"slabs": f"{st.path}/slabs", "block_len": str(length), "columns": ",".join(columns), "queue": str(queue_size), "overlap": str(overlap).lower(), "bytes_per_second": str(bytes_per_second)}
    bits.write.format("griddelivery").mode("append").options(**options).save(dest)
    return dest


def send_small(df: DataFrame, dest: str) -> None:
    """A description as one file."""
    df.coalesce(1).write.mode("overwrite").json(dest)


def whole_file_bytes(cells: DataFrame, var: str, width: int = 8) -> DataFrame:
    """The bytes of every element of a variable, whatever is asked for."""
    return cells.agg((F.count("*") * width).alias("bytes")).withColumn("variable", F.lit(var))
