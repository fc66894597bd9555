"""Detector frames and event-time windows over a stream of events."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FRAME = 100


def source(spark: SparkSession, folder: str, schema, files_per_batch: int = 1) -> DataFrame:
    """A folder of Parquet files replayed file by file, oldest first; files of one age have no order, and rows older than the watermark of those before are late."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def peaks(events: DataFrame, cut: float, late: str = "1 hour") -> DataFrame:
    """Frames of FRAME events whose largest value exceeds the cut."""
    e = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    f = e.groupBy(F.floor(F.col("event_id") / FRAME).alias("frame")).agg(F.count("*").alias("n"), F.max("value").alias("peak"))
    return f.where(F.col("peak") > cut)


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    e = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    return e.groupBy(F.window("at", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def fresh(events: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """Each key's first row within the watermark."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late).dropDuplicatesWithinWatermark(keys)


def with_coordinates(events: DataFrame, coords: DataFrame, key: str) -> DataFrame:
    """Stream rows with a static coordinate table of a checked size."""
    return events.join(F.broadcast(coords) if coords.count() <= 10_000 else coords, key, "left")


def sliding(events: DataFrame, width: str = "1 hour", step: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    e = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    return e.groupBy(F.window("at", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """A key's rows with no longer gap between them."""
    e = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    g = e.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("until"), "n")


def interval_join(a: DataFrame, b: DataFrame, within: str = "6 hours", late: str = "1 hour") -> DataFrame:
    """Pairs of two streams (event_id, user_id, ts): b's row at or after a's, no later than ``within``; watermarks bound the state."""
    x = a.select(F.col("event_id").alias("a"), F.col("user_id").alias("user_a"), F.col("ts").cast("timestamp").alias("ta")).withWatermark("ta", late)
    y = b.select(F.col("event_id").alias("b"), F.col("user_id").alias("user_b"), F.col("ts").cast("timestamp").alias("tb")).withWatermark("tb", late)
    return x.join(y, F.expr(f"user_a = user_b and tb >= ta and tb <= ta + interval {within}")).select("a", "b")


def diverted(batch: DataFrame, watermark) -> tuple[DataFrame, DataFrame]:
    """(rows in time, late rows) of a micro-batch, by a watermark given as a timestamp."""
    late = F.col("ts") < F.lit(watermark)
    return batch.where(~late), batch.where(late)
