"""Online training: a stream of measured queries updates versioned parameters until they are stable."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.cost import Online


def start(log: DataFrame, online: Online, checkpoint: str):
    """``log``: query_id, bucket, seconds per segment. Batches hold a bounded number of finished queries, summed per bucket first."""

    def put(batch: DataFrame, number: int) -> None:
        per = batch.groupBy("bucket").agg(F.avg("x").alias("x")).orderBy("bucket").collect()  # at most one row a bucket
        for r in per:
            if not online.stable:
                online.update(r.bucket, r.x)

    return log.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
