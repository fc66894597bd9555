"""Streams replayed file by file equal their batch twins; restarts change nothing; late and repeated rows."""

import datetime as dt
import os

import pytest
from pyspark.sql import functions as F

from gridsubset.cost import Online
from gridsubset.streaming import frames, ingest, online


@pytest.fixture(scope="module")
def replay(spark, sf, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("events") / "in")
    e = spark.read.parquet(f"{sf}/events.parquet")
    e.repartitionByRange(5, "ts").sortWithinPartitions("ts").write.parquet(folder)
    for i, name in enumerate(sorted(f for f in os.listdir(folder) if f.startswith("part-"))):
        os.utime(os.path.join(folder, name), (1_700_000_000 + 100 * i,) * 2)  # replayed in order of age: in order of time, so no row is late
    return folder, e


def _into(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None


def test_ingested_index_equals_the_batch_index(spark, replay, tmp_path):
    folder, e = replay
    for _ in range(2):  # the second start finds nothing new
        ingest.start(frames.source(spark, folder, e.schema), str(tmp_path / "ix"), str(tmp_path / "cp")).awaitTermination(120)
    got = ingest.counts(spark.read.parquet(str(tmp_path / "ix")))
    assert got.exceptAll(ingest.counts(ingest.vectors(e))).count() == 0 and got.agg(F.sum("n")).first()[0] == e.count()


def test_a_repeated_batch_sets_the_same_bits(spark, replay):
    v = ingest.vectors(replay[1])
    assert ingest.counts(v.unionByName(v)).exceptAll(ingest.counts(v)).count() == 0


def test_frames_and_windows(spark, replay):
    folder, e = replay
    cut = e.agg(F.percentile("value", F.lit(0.9))).first()[0]
    _into(frames.peaks(frames.source(spark, folder, e.schema), cut), "peaks", "complete")
    want = e.groupBy(F.floor(F.col("event_id") / 100).alias("frame")).agg(F.count("*").alias("n"), F.max("value").alias("peak")).where(F.col("peak") > cut)
    assert spark.table("peaks").exceptAll(want).count() == 0 and spark.table("peaks").count() == want.count()
    _into(frames.tumbling(frames.source(spark, folder, e.schema)), "tumbling", "complete")
    assert spark.table("tumbling").agg(F.sum("n")).first()[0] == e.count()


def test_repeats_and_late_rows_go(spark, tmp_path):
    t = lambda h: dt.datetime(2024, 1, 1, h)
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double"
    for i, rows in enumerate([[(1, t(1), 1, "a", 1.0), (1, t(1), 1, "a", 1.0)], [(2, t(10), 1, "a", 1.0)], [(4, t(10), 1, "a", 1.0)], [(3, t(2), 1, "a", 1.0), (4, t(10), 1, "a", 1.0)]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
        for f in (tmp_path / f"in/{i}").iterdir():
            os.utime(f, (1_700_000_000 + 100 * i,) * 2)  # files are replayed in order of age
    src = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    _into(frames.fresh(src, ["event_id"]), "fresh")
    assert sorted(r.event_id for r in spark.table("fresh").collect()) == [1, 2, 4]


def test_stream_with_static_coordinates(spark, replay):
    folder, e = replay
    names = e.select("event_type").distinct().withColumn("code", F.length("event_type"))
    _into(frames.with_coordinates(frames.source(spark, folder, e.schema), names, "event_type"), "coded")
    assert spark.table("coded").where("code is null").count() == 0 and spark.table("coded").count() == e.count()


def test_online_training_from_a_stream(spark, tmp_path):
    for i in range(6):
        spark.createDataFrame([(i, 0, 5.0 + 0.001 * i)], "query_id long, bucket int, x double").coalesce(1).write.parquet(str(tmp_path / f"log/{i}"))
    log = spark.readStream.schema("query_id long, bucket int, x double").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "log"))
    o = Online()
    online.start(log, o, str(tmp_path / "cp")).awaitTermination(120)
    assert o.stable and o.mean[0][1] == pytest.approx(5, abs=0.01)


def test_sliding_sessions_and_joined_streams(spark, replay):
    folder, e = replay
    src = lambda: frames.source(spark, folder, e.schema)
    _into(frames.sliding(src()), "sliding", "complete")
    assert spark.table("sliding").agg(F.sum("n")).first()[0] == 2 * e.count()
    _into(frames.sessions(src()), "sessions")  # a session is given once the watermark has passed its end
    batch = e.groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "2 hours").alias("w")).agg(F.count("*").alias("n"))
    want = batch.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("until"), "n")
    ended = want.where(F.col("until") <= F.lit(e.agg(F.max(F.col("ts").cast("timestamp")) - F.expr("interval 1 hour")).first()[0]))
    given = spark.table("sessions")
    assert given.exceptAll(ended).count() == 0 and given.count() == ended.count() > 0.9 * want.count()
    kind = lambda df, k: df.where(F.col("event_type") == k)
    _into(frames.interval_join(kind(src(), "click"), kind(src(), "purchase"), late="30 days"), "pairs")
    a, b = kind(e, "click").selectExpr("event_id a", "user_id u", "ts ta"), kind(e, "purchase").selectExpr("event_id b", "user_id u", "ts tb")
    want = a.join(b, "u").where("tb >= ta and tb <= ta + interval 6 hours").select("a", "b")
    assert spark.table("pairs").exceptAll(want).count() == 0 and spark.table("pairs").count() == want.count()


def test_late_rows_are_diverted(spark, replay):
    e = replay[1]
    mark = e.agg(F.expr("percentile_approx(ts, 0.3)")).first()[0]
    on_time, late = frames.diverted(e, mark)
    assert on_time.count() + late.count() == e.count() and late.count() > 0 and late.where(F.col("ts") >= F.lit(mark)).count() == 0
