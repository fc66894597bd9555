"""Index vectors of arriving events: each micro-batch is turned into bitmaps and appended; readers OR what they find.

Bits are keyed by position, so a batch that is written again after a failure sets the same bits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLOCK, WIDTH, BINS = 4096, 50.0, 10


def bin_of(value: Column) -> Column:
    return F.least(F.floor(value / WIDTH), F.lit(BINS - 1)).cast("int")


def vectors(events: DataFrame) -> DataFrame:
    """block_id, bin_id, bm of a batch."""
    cells = events.select(F.floor(F.col("event_id") / BLOCK).alias("block_id"), bin_of(F.col("value")).alias("bin_id"), F.pmod("event_id", F.lit(BLOCK)).alias("bit"))
    return cells.groupBy("block_id", "bin_id").agg(F.bitmap_construct_agg("bit").alias("bm"))


def counts(index: DataFrame) -> DataFrame:
    """Hits per block and bin; vectors of several batches are combined first."""
    return index.groupBy("block_id", "bin_id").agg(F.bitmap_count(F.bitmap_or_agg("bm")).alias("n"))


def start(events: DataFrame, path: str, checkpoint: str):
    """Appends every micro-batch's vectors under its batch number; what has arrived is processed, then the query ends."""

    def put(batch: DataFrame, number: int) -> None:
        vectors(batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return events.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
