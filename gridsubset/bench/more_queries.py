"""Queries on descriptions, sources, functions of Arrow, and measures."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset import access, cost, descriptors, service, transfer
from gridsubset import segment as sg
from gridsubset.bench import measures
from gridsubset.bench.model_queries import _BALANCED, _LH, _PL, _POINT, TRAINING, modelled
from gridsubset.bench.subset_queries import BL, MID, SERIES, _series_low
from gridsubset.index import codec
from gridsubset.index.evaluate import evaluate
from gridsubset.model.testgrids import CUBE_SQL
from gridsubset.query.ast import Value
from gridsubset.session import ship
from gridsubset.store import opened
from gridsubset.tables import checkpoint_dir, table


def describe_layout(spark: SparkSession, sf: str) -> DataFrame:
    return descriptors.layout(opened(spark, sf, "cube").grid).select("variable", "dtype", "axis", "axis_name", "length", F.array_join("coordinates", ",").alias("coordinates"))


def describe_distribution(spark: SparkSession, sf: str) -> DataFrame:
    return descriptors.distribution(_series_low(spark, sf)[2], "value")


def describe_distribution_scan(spark: SparkSession, sf: str) -> DataFrame:
    st, bins, _ = _series_low(spark, sf)
    return descriptors.distribution_scan(st.grid, "value", bins)


def describe_groups(spark: SparkSession, sf: str) -> DataFrame:
    return descriptors.flatten_groups(table(spark, sf, "documents"), ["source", "lang"], "doc_id")


def describe_physical(spark: SparkSession, sf: str) -> DataFrame:
    return descriptors.physical(table(spark, sf, "events")).agg(F.count("*").alias("files"), F.sum("rows").alias("rows"))


def describe_all(spark: SparkSession, sf: str) -> DataFrame:
    return descriptors.describe(opened(spark, sf, "series")).groupBy("part").agg(F.count("*").alias("rows")).where("part <> 'physical'")


_CASES = "case when value < 10 then 0 when value < 20 then 1 when value < 40 then 2 when value < 80 then 3 when value < 160 then 4 when value < 320 then 5 else 6 end"
_AXES = "(select * from (values (0, 'month', 'month_start'), (1, 'size', 'part_size'), (2, 'nation', 'nation_name,region_name')) as t(axis, axis_name, coordinates))"


def scan_netcdf_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    """The matrix written as a classic file and read back through its header. A file of a local folder is read by local executors."""
    from gridsubset.sources.netcdf_classic import NetcdfClassic, write

    ship(spark)
    spark.dataSource.register(NetcdfClassic)
    rows = table(spark, sf, "embeddings").orderBy("vec_id").select("embedding").toArrow()  # the test matrix, at most a few thousand rows
    a = np.array(rows.column("embedding").to_pylist(), np.float32)
    folder = checkpoint_dir(spark)
    local = folder.removeprefix("file://").removeprefix("file:")
    path = os.path.join(local if os.path.isdir(local) else tempfile.mkdtemp(), f"matrix-{os.getpid()}.nc")
    write(path, [("vec", a.shape[0]), ("component", a.shape[1])], {"embedding": (["vec", "component"], a)})
    return spark.read.format("netcdf_classic").option("path", path).option("variable", "embedding").option("slab", 8192).load().select("pos", F.col("embedding").cast("double").alias("embedding"))


def scan_gridsubset_pushdown(spark: SparkSession, sf: str) -> DataFrame:
    from gridsubset.sources.grid_source import GridSubset

    ship(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the running session
    spark.dataSource.register(GridSubset)
    st = opened(spark, sf, "series")
    return spark.read.format("gridsubset").option("path", f"{st.path}/cells").load().where("pos >= 2000 and pos < 2500 and value > 10").select("pos", "value")


def udf_rle_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    low = _series_low(spark, sf)[2].select("bin_id", "block_id", "bm")
    back = codec.decoded(codec.encoded(low))
    return back.groupBy("bin_id").agg(F.sum(F.bitmap_count("bm")).cast("long").alias("n"))


def udf_positions(spark: SparkSession, sf: str) -> DataFrame:
    """Set bits by an Arrow scalar function and explode."""
    from pyspark.sql.functions import arrow_udf

    ship(spark)

    @arrow_udf("array<int>")
    def bits_of(bm: pa.Array) -> pa.Array:
        return pa.array([codec.bits(b).astype(np.int32) for b in bm.to_pylist()], pa.list_(pa.int32()))

    rb = evaluate(opened(spark, sf, "series"), Value("value", 20.0, 25.0))
    return rb.select("block_id", F.explode(bits_of("bm")).alias("bit")).select((F.col("block_id") * BL + F.col("bit")).alias("pos"))


def udtf_positions(spark: SparkSession, sf: str) -> DataFrame:
    """Set bits by a table function beside SQL."""
    from pyspark.sql.functions import udtf

    ship(spark)

    class BitsOf:
        def eval(self, bm: bytes):
            for i in codec.bits(bm).tolist():
                yield (i,)

    spark.udtf.register("bits_of", udtf(BitsOf, returnType="bit int"))
    evaluate(opened(spark, sf, "series"), Value("value", 20.0, 25.0)).createOrReplaceTempView("__rb")
    return spark.sql(f"select block_id * {BL} + bit as pos from __rb, lateral bits_of(bm)")


QUERIES = {
    "describe_layout": describe_layout, "describe_distribution": describe_distribution, "describe_distribution_scan": describe_distribution_scan, "describe_groups": describe_groups,
    "describe_physical": describe_physical, "describe_all": describe_all, "scan_netcdf_roundtrip": scan_netcdf_roundtrip, "scan_gridsubset_pushdown": scan_gridsubset_pushdown,
    "udf_rle_roundtrip": udf_rle_roundtrip, "udf_positions": udf_positions, "udtf_positions": udtf_positions,
}
ORACLES = {
    "describe_layout": f"select variable, 'double' as dtype, axis, axis_name, case axis_name when 'size' then 50 when 'nation' then 25 else m end::bigint as length, coordinates from (select unnest(['avg_price', 'sum_qty', 'n']) as variable), {_AXES}, (select max(month) + 1 as m from ({CUBE_SQL}))",
    "describe_distribution": f"select {_CASES} as bin_id, count(*) as n from events group by 1",
    "describe_distribution_scan": f"select {_CASES} as bin_id, count(*) as n from events group by 1",
    "describe_groups": "select '/' || source || '/' || lang as path, count(*) as members from documents group by 1",
    "describe_physical": "select 1::bigint as files, count(*) as rows from events",
    "scan_netcdf_roundtrip": "select vec_id * 64 + i - 1 as pos, embedding[i]::double as embedding from (select vec_id, embedding, unnest(range(1, 65)) as i from embeddings)",
    "scan_gridsubset_pushdown": f"select pos, value from ({SERIES}) where pos >= 2000 and pos < 2500 and value > 10",
    "udf_rle_roundtrip": f"select {_CASES} as bin_id, count(*) as n from events group by 1",
    "udf_positions": "select event_id as pos from events where value between 20 and 25",
    "udtf_positions": "select event_id as pos from events where value between 20 and 25",
}


def view_sql(spark: SparkSession, sf: str) -> DataFrame:
    """Plain SQL on the virtual relation of a grid: what the indexed path must equal."""
    name = service.register_view(opened(spark, sf, "cube"), "__cube_view")
    return spark.sql(f"select month, size, nation, nation_name, part_size, avg_price from {name} where region_name = 'ASIA' and part_size <= 3 and avg_price > 1200")


def sink_streams(spark: SparkSession, sf: str) -> DataFrame:
    """A subset delivered in three streams of equal hits, read back."""
    st = opened(spark, sf, "rows_mid")
    out = transfer.subset(st, evaluate(st, Value("l_extendedprice", 20_000, 50_000)), 3, f"{checkpoint_dir(spark)}/streams-{uuid.uuid4().hex}")
    return out.groupBy("stream_id").agg(F.count("*").alias("hits"), F.min("pos").alias("lo"), F.max("pos").alias("hi"))


def sink_whole_file(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "rows_mid")
    out = transfer.whole_file(st, 2, f"{checkpoint_dir(spark)}/streams-{uuid.uuid4().hex}")
    return out.groupBy("stream_id").agg(F.count("*").alias("cells"))


def _delivered(overlap: bool):
    def q(spark: SparkSession, sf: str) -> DataFrame:
        """All cells of a result that three streams of two tasks each sent, read back."""
        from gridsubset.sources.stream_sink import received

        st = opened(spark, sf, "rows_mid")
        dest = transfer.deliver(st, evaluate(st, Value("l_extendedprice", 20_000, 50_000)), 3, f"{checkpoint_dir(spark)}/delivery-{uuid.uuid4().hex}", 2, overlap)
        return received(spark, dest, 2, ["pos", *st.grid.variables])

    return q


def sink_overlapped(spark: SparkSession, sf: str) -> DataFrame:
    """A subset through the overlapped stream sink: its cells, read back from what every partition reported at its commit."""
    from gridsubset.sources.stream_sink import GridStream, received

    ship(spark)
    spark.dataSource.register(GridStream)
    st = opened(spark, sf, "series")
    dest = f"{checkpoint_dir(spark)}/ipc-{uuid.uuid4().hex}"
    access.points(st, evaluate(st, Value("value", 20.0, 80.0))).select("pos", "value").repartitionByRange(3, "pos").write.format("gridstream").mode("append").save(dest)
    return received(spark, dest, 1, ["pos", "value"]).select("pos", "value")


_SENT = f"select (p // 2)::int as stream_id, (p % 2)::int as part, pos, l_extendedprice, l_quantity, l_discount, l_tax from (select *, least(5, 6 * row_number() over (order by pos) // (count(*) over () + 1)) as p from {MID} where l_extendedprice between 20000 and 50000)"
QUERIES |= {"view_sql": view_sql, "sink_streams": sink_streams, "sink_whole_file": sink_whole_file, "sink_overlapped": sink_overlapped, "stream_delivery": _delivered(True), "stream_delivery_sequential": _delivered(False)}
ORACLES |= {
    "view_sql": f"select month, size, nation, n_name as nation_name, size + 1 as part_size, avg_price from ({CUBE_SQL}) join nation on nation = n_nationkey join region on n_regionkey = r_regionkey where r_name = 'ASIA' and size + 1 <= 3 and avg_price > 1200",
    "sink_streams": f"select stream_id, count(*) as hits, min(pos) as lo, max(pos) as hi from (select pos, least(2, 3 * row_number() over (order by pos) // (count(*) over () + 1))::int as stream_id from {MID} where l_extendedprice between 20000 and 50000) group by 1",
    "sink_whole_file": "select s::int as stream_id, count(*) as cells from (select pos * 2 // n as s from (select unnest(range(n)) as pos, n from (select count(*) as n from lineitem))) group by 1",
    "sink_overlapped": "select event_id as pos, value from events where value between 20 and 80",
    "stream_delivery": _SENT, "stream_delivery_sequential": _SENT,
}


# Measures over the log of the mixed requests, five methods: counts come from the index; seconds are modelled, and what they give is named so.


def log(spark: SparkSession, sf: str) -> DataFrame:
    p = modelled(spark, sf).where(f"not ({TRAINING})")
    est = F.when(F.col("blocks") * 105 + F.col("fs") * 0.002 < F.col("segments") * 5 + F.col("hits") * 0.01, "filter").otherwise("segments")
    p = p.withColumn("choice", est)
    read = {"segments": F.col("direct_s"), "filter": F.col("filter_s"), "points": cost.point_cost(F.col("hits")), "whole": F.col("blocks") * 105.0, "hybrid": F.when(est == "filter", F.col("filter_s")).otherwise(F.col("direct_s"))}
    sent = lambda m: F.col("n" if m == "whole" else "hits") * 8 / 2.5e7 * 100
    each = [F.struct(F.lit(m).alias("method"), r.alias("read_s"), sent(m).alias("send_s"), F.lit(0.0 if m == "whole" else 0.5).alias("index_s")) for m, r in read.items()]
    return p.select("query_id", "hits", "n", "segments", "blocks", "choice", (F.col("query_id") % 4 + 1).alias("streams"), F.explode(F.array(*each)).alias("x")).select("query_id", "hits", "n", "segments", "blocks", "choice", "streams", "x.*")


def _rounded(df: DataFrame, places: int = 4) -> DataFrame:
    return df.select(*[F.round(c, places).alias(c) if t == "double" else F.col(c).cast("long").alias(c) if t in ("bigint", "int") else F.col(c) for c, t in df.dtypes])


_LOG = f"""select query_id, hits, n, segments, blocks, choice, query_id % 4 + 1 as streams, method, case method when 'segments' then direct_s when 'filter' then filter_s when 'points' then {_POINT('hits')} when 'whole' then blocks * 105.0::double else case when choice = 'filter' then filter_s else direct_s end end as read_s,
  case when method = 'whole' then n else hits end * 8 / 2.5e7 * 100 as send_s, case when method = 'whole' then 0.0 else 0.5 end::double as index_s
  from (select *, case when blocks * 105 + fs * 0.002::double < segments * 5 + hits * 0.01::double then 'filter' else 'segments' end as choice from ({_PL}) where query_id // 6 % 6 <> 0), (select unnest(['segments', 'filter', 'points', 'whole', 'hybrid']) as method)"""
_CL = "case when hits * 100 / n < 1 then '<1' when hits * 100 / n < 10 then '1-10' when hits * 100 / n < 25 then '10-25' when hits * 100 / n < 50 then '25-50' when hits * 100 / n < 75 then '50-75' else '>75' end"
_CH = f"(select h.*, best_s, best from (select * from ({_LOG}) where method = 'hybrid') h join (select query_id, min(read_s) as best_s, arg_min(method, read_s) as best from ({_LOG}) where method in ('segments', 'filter') group by 1) using (query_id))"
_T = "index_s + read_s + send_s"
MEASURED = {
    "query_time": (measures.query_time, f"select method, round(sum(index_s), 4) as seconds from ({_LOG}) group by 1"),
    "subset_transfer_time": (measures.subset_transfer_time, f"select method, round(sum(read_s + send_s), 2) as seconds from ({_LOG}) where method <> 'whole' group by 1"),
    "read_transfer_time": (measures.read_transfer_time, f"select method, round(sum(read_s + send_s), 2) as seconds from ({_LOG}) where method = 'whole' group by 1"),
    "subset_time": (measures.subset_time, f"select method, round(sum(read_s), 2) as seconds from ({_LOG}) group by 1"),
    "speedup": (lambda x: measures.speedup(x, "whole", "hybrid"), f"select class, round(min(a / b), 4) as least, round(max(a / b), 4) as most from (select query_id, {_CL} as class, {_T} as a from ({_LOG}) where method = 'whole') join (select query_id, {_T} as b from ({_LOG}) where method = 'hybrid') using (query_id) group by 1"),
    "pct_class": (measures.pct_classes, f"select {_CL} as class, count(distinct query_id) as queries from ({_LOG}) group by 1"),
    "mean_segment": (measures.mean_segment, f"select round(sum(hits) / sum(segments), 4) as mean_len from ({_LOG})"),
    "reads": (measures.reads, f"select sum(hits)::bigint as points, sum(segments)::bigint as segments from ({_LOG})"),
    "crossover": (measures.crossover, f"select round(min(case when f < s then pct end), 4) as pct from (select query_id, hits * 100 / n as pct, max(read_s) filter (method = 'segments') as s, max(read_s) filter (method = 'filter') as f from ({_LOG}) group by 1, 2)"),
    "choice_accuracy": (measures.choice_accuracy, f"select round(avg((choice = best)::int), 4) as accuracy, round(min(case when choice <> best then hits * 100 / n end), 4) as wrong_from, round(max(case when choice <> best then hits * 100 / n end), 4) as wrong_to from {_CH}"),
    "regret": (measures.regret, f"select round(max(read_s / best_s - 1), 4) as most, round(quantile_cont(read_s / best_s - 1, 0.95), 4) as p95 from {_CH}"),
    "bandwidth_use": (lambda x: measures.bandwidth_use(x, 200.0), f"select streams, round(sum(hits * 8 * 8 / 1e6) / sum(send_s) / 200, 4) as share from ({_LOG}) group by 1"),
    "io_counters": (measures.io_counters, f"select method, sum(case when method in ('points', 'segments') then hits * 8 else n * 8 end)::bigint as bytes, sum(case method when 'points' then hits when 'segments' then segments when 'whole' then 1 else blocks end)::bigint as prepares, sum(case method when 'points' then hits when 'segments' then segments when 'whole' then 1 else blocks end)::bigint as locates, sum(case when method = 'filter' then blocks else 0 end)::bigint as blocks_loaded, sum(case when method = 'filter' then least(hits, n - hits) else 0 end)::bigint as elements_filtered from ({_LOG}) group by 1"),
}


def _measure(f, places: int):
    return lambda s, d: _rounded(f(log(s, d)), places)


#: What is counted, not timed; the others come from modelled seconds.
COUNTED = ("pct_class", "mean_segment", "reads", "io_counters")
_named = lambda k: f"measure_{k}" if k in COUNTED else f"model_{k}"
QUERIES |= {_named(k): _measure(f, 2 if "transfer" in k or k == "subset_time" else 4) for k, (f, _) in MEASURED.items()}
ORACLES |= {_named(k): q for k, (_, q) in MEASURED.items()}


def measure_imbalance(spark: SparkSession, sf: str) -> DataFrame:
    """Of three streams cut at equal numbers of blocks' hits."""
    st = opened(spark, sf, "rows_long")
    counts = sg.counted(evaluate(st, Value("l_extendedprice", hi=30_000.0)))
    return _rounded(measures.imbalance(sg.split_balanced(counts, 3, BL).groupBy("stream_id").agg(F.sum("n_ones").alias("hits"))), 6)


def measure_exactness(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "rows_mid")
    p = Value("l_extendedprice", 20_000, 50_000)
    return measures.exactness(access.hybrid_blocks(st, evaluate(st, p)).select("pos", "l_extendedprice"), access.scan_filter(st, "l_extendedprice between 20000 and 50000").select("pos", "l_extendedprice"))


def measure_index_size(spark: SparkSession, sf: str) -> DataFrame:
    return _rounded(measures.index_size(_series_low(spark, sf)[2]))


QUERIES |= {"measure_imbalance": measure_imbalance, "measure_exactness": measure_exactness, "measure_index_size": measure_index_size}
ORACLES |= {
    "measure_imbalance": f"select round(max(h) / avg(h), 6) as imbalance from (select stream_id, sum(n_ones) as h from (with pre as (select *, sum(n_ones) over (order by block_id) as upto, sum(n_ones) over () as total from (select pos // {BL} as block_id, count(*) as n_ones from ({_LH}) group by 1)) {_BALANCED}) group by 1)",
    "measure_exactness": "select 0::bigint as missing, 0::bigint as extra",
    "measure_index_size": f"select 'value' as variable, 0::bigint as level, count(*) as vectors, count(*) * 4096 as bytes from (select distinct {_CASES}, event_id // {BL} from events)",
}
