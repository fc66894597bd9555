"""Queries on segments, costs, training, streams and workloads: counts from the index, arithmetic in columns, SQL twins over direct filters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset import cost, transfer
from gridsubset import segment as sg
from gridsubset.bench.subset_queries import BL, LONG, MID, SHORT
from gridsubset.bench.workload import log_sql, request_log
from gridsubset.index.codec import positions, run_rows
from gridsubset.index.evaluate import evaluate
from gridsubset.model.address import ranked_values
from gridsubset.model.testgrids import CUBE_SQL
from gridsubset.query.ast import Value
from gridsubset.store import opened
from gridsubset.tables import table

PRICE = Value("l_extendedprice", 20_000, 50_000)
HITS = f"select pos from {MID} where l_extendedprice between 20000 and 50000"
ISLE = f"select block_id, min(pos) as start, count(*) as len from (select pos // {BL} as block_id, pos, pos - row_number() over (partition by pos // {BL} order by pos) as g from ({HITS})) group by block_id, g"


def _rb(spark: SparkSession, sf: str, grid: str = "rows_mid", p: Value = PRICE):
    st = opened(spark, sf, grid)
    return st, evaluate(st, p)


def _segs(spark: SparkSession, sf: str, gap: int = 0) -> DataFrame:
    st, rb = _rb(spark, sf)
    return sg.islands(positions(rb, st.grid.block_len), gap)


def _out(df: DataFrame) -> DataFrame:
    return df.select("start", "len")


QUERIES = {
    "segments_per_block": lambda s, d: _segs(s, d).select("block_id", "start", "len"),
    "segments_merged": lambda s, d: _out(sg.merged(_segs(s, d), BL)),
    "segments_gap": lambda s, d: _out(sg.merged(_segs(s, d, 3), BL, 3)),
    "segment_length_stats": lambda s, d: sg.merged(_segs(s, d), BL).agg(F.count("*").alias("segments"), F.sum("hits").cast("long").alias("hits"), F.round(F.sum("hits") / F.count("*"), 6).alias("mean_len"), F.max("len").alias("longest")),
    "udaf_runs": lambda s, d: (lambda x: run_rows(x[1], BL))(_rb(s, d)),
}
_WHOLE = f"select min(pos) as start, count(*) as len from (select pos, pos - row_number() over (order by pos) as g from ({HITS})) group by g"
ORACLES = {
    "segments_per_block": ISLE,
    "segments_merged": _WHOLE,
    "segments_gap": f"select min(pos) as start, max(pos) - min(pos) + 1 as len from (select pos, sum(o) over (order by pos) as g from (select pos, case when pos - lag(pos) over (order by pos) - 1 <= 3 then 0 else 1 end as o from ({HITS}))) group by g",
    "segment_length_stats": f"select count(*) as segments, sum(len)::bigint as hits, round(sum(len) / count(*), 6) as mean_len, max(len) as longest from ({_WHOLE})",
    "udaf_runs": ISLE,
}

# Costs.

_P = cost.FIXED
_FILTER = lambda blocks, fs, p=_P: f"({blocks} * {p['prepare'] + p['locate'] + p['load_block']}::double + {fs} * {p['filter']}::double)"
_SEGMENT = lambda segs, hits, p=_P, own=None: f"({p['segmenting'] if own is None else own}::double + {segs} * {p['prepare'] + p['locate']}::double + {hits} * {p['element']}::double)"
_POINT = lambda hits, p=_P: f"({hits} * {p['prepare'] + p['locate'] + p['element']}::double)"
SWEEP = [5, 10, 20, 30, 35, 40, 45, 50, 55, 60, 65, 70, 80, 90, 95]
ORDERED = {"rows_long": LONG, "rows_mid": MID, "rows_short": SHORT}


def _counts(spark: SparkSession, sf: str, grid: str, p: Value) -> DataFrame:
    """hits, blocks, fs, segments of one query, one row."""
    st, rb = _rb(spark, sf, grid, p)
    return cost.query_counts(rb, sg.islands(positions(rb, BL)), BL)


def cost_four_formulas(spark: SparkSession, sf: str) -> DataFrame:
    c = _counts(spark, sf, "rows_mid", PRICE)
    fs = cost.rarer(F.col("hits"), F.lit(opened(spark, sf, "rows_mid").grid.size))
    n_blocks = F.lit(opened(spark, sf, "rows_mid").grid.blocks)
    return c.select(F.round(cost.filter_cost(n_blocks, fs), 6).alias("filter"), fs.cast("long").alias("fs"), F.round(cost.point_cost(F.col("hits")), 6).alias("points"), F.round(cost.segment_cost(F.col("segments"), F.col("hits")), 6).alias("segments"))


def _best(filter_: str = "cost_filter", direct: str = "cost_segments"):
    return F.when(F.col(filter_) < F.col(direct), "filter").otherwise("segments").alias("choice")


def cost_choice_query(spark: SparkSession, sf: str) -> DataFrame:
    c = _counts(spark, sf, "rows_mid", PRICE)
    return c.select(F.round(cost.filter_cost(F.col("blocks"), F.col("fs")), 6).alias("cost_filter"), F.round(cost.segment_cost(F.col("segments"), F.col("hits")), 6).alias("cost_segments")).select("*", _best())


def cost_choice_block(spark: SparkSession, sf: str) -> DataFrame:
    st, rb = _rb(spark, sf)
    c = cost.block_choice(cost.block_counts(rb, sg.islands(positions(rb, BL)), st.grid), cost.FAST_DISK)
    return c.select("block_id", "n", "hits", "segments", F.round("cost_filter", 6).alias("cost_filter"), F.round("cost_segments", 6).alias("cost_segments"), "choice")


_BLOCKS = f"select block_id, sum(len)::bigint as hits, count(*) as segments from ({ISLE}) group by 1"
_QC = f"select sum(hits)::bigint as hits, sum(segments)::bigint as segments, count(*) as blocks, sum(least(hits, {BL} - hits))::bigint as fs from ({_BLOCKS})"
QUERIES |= {"cost_four_formulas": cost_four_formulas, "cost_choice_query": cost_choice_query, "cost_choice_block": cost_choice_block}
ORACLES |= {
    "cost_four_formulas": f"select round({_FILTER('b', 'fs')}, 6) as filter, fs, round({_POINT('hits')}, 6) as points, round({_SEGMENT('segments', 'hits')}, 6) as segments from (select hits, segments, least(hits, n - hits) as fs, ceil(n / {BL})::bigint as b from ({_QC}), (select count(*) as n from lineitem))",
    "cost_choice_query": f"select *, case when cost_filter < cost_segments then 'filter' else 'segments' end as choice from (select round({_FILTER('blocks', 'fs')}, 6) as cost_filter, round({_SEGMENT('segments', 'hits')}, 6) as cost_segments from ({_QC}))",
    "cost_choice_block": f"select *, case when cost_filter < cost_segments then 'filter' else 'segments' end as choice from (select block_id, least({BL}, total - block_id * {BL}) as n, hits, segments, round({_FILTER('1', f'least(hits, least({BL}, total - block_id * {BL}) - hits)', cost.FAST_DISK)}, 6) as cost_filter, round({_SEGMENT('segments', 'hits', cost.FAST_DISK, 0)}, 6) as cost_segments from ({_BLOCKS}), (select count(*) as total from lineitem))",
}


def sweep(spark: SparkSession, sf: str) -> DataFrame:
    """grid, pct, hits, segments, n, blocks of value thresholds at percentages of the rows, for three orders of the same values.

    All thresholds are counted in one pass without a row per threshold: runs begin where a hit follows a miss.
    """
    qs = ranked_values(opened(spark, sf, "rows_mid").cells, "l_extendedprice", SWEEP, 100)
    v, prev, out = F.col("v"), F.col("prev"), None
    hit = [F.count(F.when(v <= q, 1)).alias(f"h{p}") for p, q in zip(SWEEP, qs, strict=True)]
    run = [F.count(F.when((v <= q) & (prev.isNull() | (prev > q)), 1)).alias(f"s{p}") for p, q in zip(SWEEP, qs, strict=True)]
    for name in ORDERED:
        st = opened(spark, sf, name)
        cells = st.cells.select("block_id", F.col("l_extendedprice").alias("v"), F.lag("l_extendedprice").over(W.partitionBy("block_id").orderBy("pos")).alias("prev"))
        one = cells.agg(*hit, *run).select(F.explode(F.array(*[F.struct(F.lit(p).cast("long").alias("pct"), F.col(f"h{p}").alias("hits"), F.col(f"s{p}").alias("segments")) for p in SWEEP])).alias("x"))
        one = one.select(F.lit(name).alias("grid"), "x.*", F.lit(st.grid.size).alias("n"), F.lit(st.grid.blocks).alias("blocks"))
        out = one if out is None else out.unionByName(one)
    return out


#: Unit times of two platforms that differ in how fast a block is loaded. An element read directly costs more than one of a loaded block.
_DISK = {"prepare": 5.0, "locate": 40.0, "element": 0.1, "filter": 0.002, "segmenting": 2.0}
PLATFORMS = {"slow_disk": _DISK | {"load_block": 266.0}, "fast_disk": _DISK | {"load_block": 238.0}}


def sweep_costs(spark: SparkSession, sf: str) -> DataFrame:
    s, out = sweep(spark, sf), None
    for name, p in PLATFORMS.items():
        one = s.select(F.lit(name).alias("platform"), "grid", "pct", F.round(cost.filter_cost(F.col("blocks"), cost.rarer(F.col("hits"), F.col("n")), p), 6).alias("cost_filter"), F.round(cost.segment_cost(F.col("segments"), F.col("hits"), p), 6).alias("cost_segments"), F.round(cost.point_cost(F.col("hits"), p), 6).alias("cost_points"))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES |= {
    "sweep_segments": lambda s, d: sweep(s, d).select("grid", "pct", "hits", "segments", F.round(F.col("hits") / F.col("segments"), 6).alias("mean_len")),
    "sweep_costs": sweep_costs,
    "sweep_choice": lambda s, d: sweep_costs(s, d).select("platform", "grid", "pct", _best(), F.round(F.col("cost_points") / F.col("cost_segments"), 6).alias("points_to_segments")),
    "sweep_crossover": lambda s, d: sweep_costs(s, d).groupBy("platform", "grid").agg(F.min(F.when(F.col("cost_filter") < F.col("cost_segments"), F.col("pct"))).alias("crossover_pct")),
}
_SW = " union all ".join(
    f"select '{n}' as grid, pct, count(*) as hits, count(*) filter (prev is null or prev > q) as segments, any_value(total) as n, any_value(ceil(total / {BL})::bigint) as blocks from (select l_extendedprice as v, lag(l_extendedprice) over (partition by pos // {BL} order by pos) as prev from {q}), (select pct, min(l_extendedprice) filter (upto * 100 >= pct * total) as q, any_value(total) as total from (select l_extendedprice, sum(count(*)) over (order by l_extendedprice) as upto, sum(count(*)) over () as total from lineitem group by 1), (select unnest([{', '.join(map(str, SWEEP))}])::bigint as pct) group by 1) where v <= q group by pct"
    for n, q in ORDERED.items()
)
_SC = " union all ".join(f"select '{n}' as platform, grid, pct, round({_FILTER('blocks', 'least(hits, n - hits)', p)}, 6) as cost_filter, round({_SEGMENT('segments', 'hits', p)}, 6) as cost_segments, round({_POINT('hits', p)}, 6) as cost_points from ({_SW})" for n, p in PLATFORMS.items())
ORACLES |= {
    "sweep_segments": f"select grid, pct, hits, segments, round(hits / segments, 6) as mean_len from ({_SW})",
    "sweep_costs": _SC,
    "sweep_choice": f"select platform, grid, pct, case when cost_filter < cost_segments then 'filter' else 'segments' end as choice, round(cost_points / cost_segments, 6) as points_to_segments from ({_SC})",
    "sweep_crossover": f"select platform, grid, min(case when cost_filter < cost_segments then pct end) as crossover_pct from ({_SC}) group by 1, 2",
}

# Training on the log of the mixed requests: counts come from the index, seconds from known unit times with a fixed disturbance of up to 2 %.


def modelled(spark: SparkSession, sf: str) -> DataFrame:
    """The log with seconds of both methods by known unit times, so that a fit can be held against them."""
    noise = 1 + 0.02 * F.sin(F.col("query_id").cast("double"))
    return request_log(spark, sf).withColumns({"direct_s": (F.col("segments") * 5 + F.col("hits") * 0.01) * noise, "filter_s": (F.col("blocks") * 105 + F.col("fs") * 0.002) * noise})


TRAINING = "query_id div 6 % 6 = 0"  # every sixth request of each class


def train_fit_filter(spark: SparkSession, sf: str) -> DataFrame:
    log = modelled(spark, sf).where(TRAINING).select(F.col("blocks").cast("double").alias("blocks"), F.col("fs").cast("double").alias("fs"), F.col("filter_s").alias("seconds"))
    return cost.fit_filter(log).select(F.round("per_block", 4).alias("per_block"), F.round("per_element", 6).alias("per_element"), "n_obs")


def _fitted(spark: SparkSession, sf: str) -> DataFrame:
    return cost.fit_direct(modelled(spark, sf).where(TRAINING).withColumn("seconds", F.col("direct_s")))


def train_fit_buckets(spark: SparkSession, sf: str) -> DataFrame:
    return _fitted(spark, sf).select("pct_bucket", F.round("per_segment", 3).alias("per_segment"), F.round("per_element", 5).alias("per_element"), "n_obs")


def train_borrowed(spark: SparkSession, sf: str) -> DataFrame:
    some = _fitted(spark, sf).where("pct_bucket in (2, 5, 6)")
    return cost.borrowed(some, spark).select("pct_bucket", "from_bucket")


def train_online_trace(spark: SparkSession, sf: str) -> DataFrame:
    """Versions of the running mean of seconds per segment of the first 40 queries, one observation after the other."""
    seen = modelled(spark, sf).where("query_id between 1 and 40").orderBy("query_id").select("query_id", (F.col("filter_s") / F.col("blocks")).alias("x")).collect()  # a trace of 40 rows
    online = cost.Online()
    for r in seen:
        online.update(0, r.x)
    return spark.createDataFrame([(v, n, round(m, 6)) for v, _, n, m in online.versions], "version long, n_obs long, mean double")


def _validated(spark: SparkSession, sf: str) -> DataFrame:
    f = train_fit_filter(spark, sf).select(F.col("per_block").alias("fb"), F.col("per_element").alias("fe"))
    p = modelled(spark, sf).where(f"not ({TRAINING})").withColumn("pct_bucket", cost.bucket(F.col("hits"), F.col("n")))
    j = p.join(F.broadcast(train_fit_buckets(spark, sf)), "pct_bucket").join(F.broadcast(f))
    est_f, est_d = F.col("blocks") * F.col("fb") + F.col("fs") * F.col("fe"), F.col("segments") * F.col("per_segment") + F.col("hits") * F.col("per_element")
    choice = F.when(est_f < est_d, "filter").otherwise("segments")
    j = j.withColumns({"choice": choice, "best": F.when(F.col("filter_s") < F.col("direct_s"), "filter").otherwise("segments"), "best_s": F.least("filter_s", "direct_s")})
    return j.withColumn("chosen_s", F.when(F.col("choice") == "filter", F.col("filter_s")).otherwise(F.col("direct_s")))


def validate_regret(spark: SparkSession, sf: str) -> DataFrame:
    v = _validated(spark, sf)
    return v.agg(F.count("*").alias("queries"), F.round(F.avg((F.col("choice") == F.col("best")).cast("double")), 4).alias("accuracy"), F.round(F.max(F.col("chosen_s") / F.col("best_s") - 1), 4).alias("max_regret"))


QUERIES |= {"train_fit_filter": train_fit_filter, "train_fit_buckets": train_fit_buckets, "train_borrowed": train_borrowed, "train_online_trace": train_online_trace, "validate_regret": validate_regret}
_PL = f"""select *, (segments * 5 + hits * 0.01::double) * noise as direct_s, (blocks * 105 + fs * 0.002::double) * noise as filter_s from (select *, 1 + 0.02::double * sin(query_id) as noise from ({log_sql("rows_mid", BL)}))"""
_FF = f"select round((bt * ff - ft * bf) / (bb * ff - bf * bf), 4) as per_block, round((ft * bb - bt * bf) / (bb * ff - bf * bf), 6) as per_element, n_obs from (select sum(b * b) as bb, sum(b * f) as bf, sum(f * f) as ff, sum(b * filter_s) as bt, sum(f * filter_s) as ft, count(*) as n_obs from (select blocks::double as b, fs::double as f, filter_s from ({_PL}) where query_id // 6 % 6 = 0))"
_FB = f"select pct_bucket, round((st * hh - ht * sh) / (ss * hh - sh * sh), 3) as per_segment, round((ht * ss - st * sh) / (ss * hh - sh * sh), 5) as per_element, n_obs from (select pct_bucket, sum(s * s) as ss, sum(s * h) as sh, sum(h * h) as hh, sum(s * t) as st, sum(h * t) as ht, count(*) as n_obs from (select least(9, floor(hits * 10 / n))::int as pct_bucket, segments::double as s, hits::double as h, direct_s as t from ({_PL}) where query_id // 6 % 6 = 0) group by 1)"
ORACLES |= {
    "train_fit_filter": _FF,
    "train_fit_buckets": _FB,
    "train_borrowed": "select w as pct_bucket, arg_min(b, abs(w - b) * 10 + b) as from_bucket from (select unnest(range(10))::int as w), (select unnest([2, 5, 6])::int as b) group by 1",
    "train_online_trace": f"select row_number() over (order by query_id) as version, row_number() over (order by query_id) as n_obs, round(avg(x) over (order by query_id), 6) as mean from (select query_id, filter_s / blocks as x from ({_PL}) where query_id between 1 and 40)",
    "validate_regret": f"select count(*) as queries, round(avg((choice = best)::int), 4) as accuracy, round(max(case when choice = 'filter' then filter_s else direct_s end / least(filter_s, direct_s) - 1), 4) as max_regret from (select *, case when blocks * fb + fs * fe < segments * per_segment + hits * pe then 'filter' else 'segments' end as choice, case when filter_s < direct_s then 'filter' else 'segments' end as best from (select *, least(9, floor(hits * 10 / n))::int as pct_bucket from ({_PL}) where query_id // 6 % 6 <> 0) join (select pct_bucket, per_segment, per_element as pe from ({_FB})) using (pct_bucket), (select per_block as fb, per_element as fe from ({_FF})))",
}

# Streams and links.


def _balanced(spark: SparkSession, sf: str, k: int) -> DataFrame:
    return sg.split_balanced(sg.counted(_rb(spark, sf, "rows_long", Value("l_extendedprice", hi=30_000.0))[1]), k, BL)


def _elements(spark: SparkSession, sf: str, k: int) -> DataFrame:
    st, rb = _rb(spark, sf, "rows_long", Value("l_extendedprice", hi=30_000.0))
    return sg.split_elements(positions(rb, BL), sg.counted(rb), k)


def _even(spark: SparkSession, sf: str, k: int) -> DataFrame:
    st, rb = _rb(spark, sf, "rows_long", Value("l_extendedprice", hi=30_000.0))
    return positions(rb, BL).withColumn("stream_id", F.floor(F.col("pos") * k / st.grid.size).cast("int"))


def stream_imbalance(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for how, made in (("even", _even), ("elements", _elements)):
        n = made(spark, sf, 4).groupBy("stream_id").agg(F.count("*").alias("hits"))
        one = n.agg(F.round(F.max("hits") * 4 / F.sum("hits"), 6).alias("imbalance")).withColumn("split", F.lit(how))
        out = one if out is None else out.unionByName(one)
    return out


def stream_makespan(spark: SparkSession, sf: str) -> DataFrame:
    """Per class of result, chunks of one block's hits each: read by the cost model, sent over the campus link."""
    st, rb = _rb(spark, sf, "rows_mid", PRICE)
    c = cost.block_counts(rb, sg.islands(positions(rb, BL)), st.grid)
    c = c.select("block_id", (F.col("block_id") % 4).alias("part"), (F.col("segments") * 0.0005 + F.col("hits") * 0.000001).alias("read_s"), (F.col("hits") * 8 / 2.5e7 * 100).alias("send_s"))
    m = transfer.makespan(c, ["part"], "block_id")
    return m.select("part", F.round("sequential", 6).alias("sequential"), F.round("overlapped", 6).alias("overlapped"))


def stream_link_time(spark: SparkSession, sf: str) -> DataFrame:
    n = table(spark, sf, "lineitem").agg((F.count("*") * 8).alias("bytes"))
    ks = spark.range(1, 6).select(F.col("id").alias("k"))
    j = transfer.links(spark).join(ks).join(n)
    return j.select("link", "k", F.round(transfer.link_time(F.col("bytes").cast("double"), F.col("mbit_s"), F.col("rtt_ms"), F.col("k").cast("double")), 6).alias("seconds"))


def model_stream_gain(spark: SparkSession, sf: str) -> DataFrame:
    """Gain of 2 to 5 streams over one by link, and the share of the bandwidth in use."""
    j = transfer.links(spark).join(spark.range(1, 6).select(F.col("id").alias("k")))
    r = j.withColumn("rate", transfer.rate(F.col("mbit_s"), F.col("rtt_ms"), F.col("k").cast("double")))
    one = r.where("k = 1").select("link", F.col("rate").alias("one"))
    return r.join(one, "link").select("link", "k", F.round(F.col("rate") / F.col("one"), 6).alias("gain"), F.round(F.col("rate") * 8 / 1e6 / F.col("mbit_s"), 6).alias("bandwidth_use"))


#: The name before it said that the query is a model; callers may still import it.
stream_sweep = model_stream_gain

#: How much larger the modelled file is, bytes a second of its disk, and seconds that a segment costs more when streams interleave, by the square of the further streams.
LARGER, DISK, SEEK = 1000.0, 4e7, 8e-4


def model_streams_by_class(spark: SparkSession, sf: str) -> DataFrame:
    """Per quarter of result sizes, seconds over the campus link of reading before sending (0 streams) and of 1 to 5 overlapped streams, summed over the logged requests.

    More streams use more of the bandwidth, but also make the disk seek more, so a further one can lose.
    """
    _, mbit, rtt = transfer.LINKS[1]
    j = request_log(spark, sf).join(spark.range(6).select(F.col("id").alias("k")))
    bytes_, k = F.col("hits") * F.lit(8 * LARGER), F.greatest(F.col("k"), F.lit(1)).cast("double")
    j = j.select("hits", "n", "k", (bytes_ / DISK).alias("read"), transfer.link_time(bytes_, F.lit(mbit), F.lit(rtt), k).alias("send"), (F.col("segments") * F.lit(SEEK) * (k - 1) * (k - 1)).alias("seek"))
    took = F.when(F.col("k") == 0, F.col("read") + F.col("send")).otherwise(F.greatest("read", "send") + F.col("seek"))
    quarter = F.least(F.floor(F.col("hits") * 4 / F.col("n")), F.lit(3)).alias("quarter")
    return j.groupBy(quarter, F.col("k").alias("streams")).agg(F.count("*").alias("queries"), F.round(F.sum(took), 4).alias("seconds"))


QUERIES |= {
    "stream_split_even": lambda s, d: sg.split_even(s, opened(s, d, "rows_long").grid.size, 4),
    "stream_split_balanced": lambda s, d: _balanced(s, d, 3),
    "stream_split_elements": lambda s, d: _elements(s, d, 4).groupBy("stream_id").agg(F.min("pos").alias("lo_pos"), F.max("pos").alias("hi_pos"), F.count("*").alias("hits")),
    "stream_imbalance": stream_imbalance, "stream_makespan": stream_makespan, "stream_link_time": stream_link_time, "model_stream_gain": model_stream_gain, "model_streams_by_class": model_streams_by_class,
}
_LH = f"select pos from {LONG} where l_extendedprice <= 30000"
_LINKS = "(select * from (values " + ", ".join(f"('{a}', {b}::double, {c}::double)" for a, b, c in transfer.LINKS) + ") as t(link, mbit, rtt)), (select unnest(range(1, 6)) as k)"
_SHARE = f"(1 - pow(1 - least(1.0::double, {transfer.WINDOW_BYTES}::double / (rtt / 1000) / (mbit * 1e6 / 8 * {transfer.USABLE})), {{k}}))"
_RATE = f"(mbit * 1e6 / 8 * {transfer.USABLE} * {_SHARE.format(k='k')})"
_BALANCED = f"""select block_id, n_ones, (select count(*) from (
    select i, arg_min(block_id, abs(upto * 3 - i * total)::double + block_id / 1e9) as last from pre, (select unnest([1, 2]) as i) group by i) c where c.last < pre.block_id)::int as stream_id from pre"""
_CAMPUS = transfer.LINKS[1]
_STREAMS = f"""select least(hits * 4 // n, 3) as quarter, k as streams, count(*) as queries, round(sum(case when k = 0 then r + s else greatest(r, s) + segments * {SEEK}::double * (greatest(k, 1) - 1) * (greatest(k, 1) - 1) end), 4) as seconds from (
  select *, hits * 8 * {LARGER} / {DISK} as r, rtt / 1000 + hits * 8 * {LARGER} / (mbit * 1e6 / 8 * {transfer.USABLE} * {_SHARE.format(k='greatest(k, 1)')}) as s
  from ({log_sql("rows_mid", BL)}), (select unnest(range(6)) as k), (select {_CAMPUS[1]}::double as mbit, {_CAMPUS[2]}::double as rtt)) group by 1, 2"""
ORACLES |= {
    "stream_split_even": "select stream_id, min(pos) as lo_pos, max(pos) as hi_pos from (select pos, (pos * 4 // n)::int as stream_id from (select unnest(range(n)) as pos, n from (select count(*) as n from lineitem))) group by 1",
    "stream_split_balanced": f"with pre as (select *, sum(n_ones) over (order by block_id) as upto, sum(n_ones) over () as total from (select pos // {BL} as block_id, count(*) as n_ones from ({_LH}) group by 1)) {_BALANCED}",
    "stream_split_elements": f"select stream_id, min(pos) as lo_pos, max(pos) as hi_pos, count(*) as hits from (select pos, least(3, 4 * row_number() over (order by pos) // (count(*) over () + 1))::int as stream_id from ({_LH})) group by 1",
    "stream_imbalance": f"select 'even' as split, round(max(c) * 4 / sum(c), 6) as imbalance from (select pos * 4 // n as s, count(*) as c from ({_LH}), (select count(*) as n from lineitem) group by 1) union all select 'elements', round(max(c) * 4 / sum(c), 6) from (select least(3, 4 * r // (h + 1)) as s, count(*) as c from (select row_number() over (order by pos) as r, count(*) over () as h from ({_LH})) group by 1)",
    "stream_makespan": f"select part, round(sum(r + s), 6) as sequential, round(max(a), 6) as overlapped from (select part, r, s, sum(r) over (partition by part order by block_id) + sum(s) over (partition by part order by block_id rows between current row and unbounded following) as a from (select block_id, block_id % 4 as part, segments * 0.0005::double + hits * 0.000001::double as r, hits * 8 / 2.5e7 * 100 as s from ({_BLOCKS}))) group by 1",
    "stream_link_time": f"select link, k, round(rtt / 1000 + b / {_RATE}, 6) as seconds from {_LINKS}, (select count(*) * 8 as b from lineitem)",
    "model_streams_by_class": _STREAMS,
    "model_stream_gain": f"select link, k, round(r / first_value(r) over (partition by link order by k), 6) as gain, round(r * 8 / 1e6 / mbit, 6) as bandwidth_use from (select *, {_RATE} as r from {_LINKS})",
}

# Workload classes, whole-file baseline.

CLASSES = ((1, "<1"), (10, "1-10"), (25, "10-25"), (50, "25-50"), (75, "50-75"), (101, ">75"))


def pct_class(pct):
    c = F.lit(None).cast("string")
    for upto, name in reversed(CLASSES):
        c = F.when(pct < upto, name).otherwise(c)
    return c


_CLASS = "case " + " ".join(f"when pct < {u} then '{n}'" for u, n in CLASSES) + " end"


def _classed(w: DataFrame) -> DataFrame:
    return w.withColumn("class", pct_class(F.col("hits") * 100 / F.col("n")))


def wl_counts(grid: str):
    return lambda s, d: _classed(request_log(s, d, grid)).groupBy("class").agg(F.count("*").alias("queries"), F.sum("hits").cast("long").alias("hits"))


def wl_whole_vs_subset(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes and modelled seconds of whole-file transfer and of subsetting per class and link, 2 streams, and the speed-up."""
    w = _classed(request_log(spark, sf))
    j = w.join(F.broadcast(transfer.links(spark)))  # three links
    k = F.lit(2.0)
    scale = F.lit(1000.0)  # bytes of a file a thousand times as large; 5 s of query processing
    whole = transfer.link_time(F.col("n") * 8 * scale, F.col("mbit_s"), F.col("rtt_ms"), k) + F.col("n") * 8 * scale / 5e8
    ours = transfer.link_time(F.col("hits") * 8 * scale, F.col("mbit_s"), F.col("rtt_ms"), k) + F.col("hits") * 8 * scale / 2.5e8 + 5
    j = j.withColumn("speedup", whole / ours)
    return j.groupBy("link", "class").agg(F.round(F.min("speedup"), 4).alias("least"), F.round(F.max("speedup"), 4).alias("most"), F.sum(F.col("hits") * 8).cast("long").alias("subset_bytes"), F.sum(F.col("n") * 8).cast("long").alias("whole_bytes"))


_CLASSED = lambda grid: f"select *, {_CLASS} as class from (select *, hits * 100 / n as pct from ({log_sql(grid, BL)}))"
_LT = lambda b: f"(rtt / 1000 + {b} / (mbit * 1e6 / 8 * {transfer.USABLE} * {_SHARE.format(k=2)}))"
QUERIES |= {
    "whole_file_bytes": lambda s, d: transfer.whole_file_bytes(opened(s, d, "rows_mid").cells, "l_extendedprice"),
    "wl_class_counts": wl_counts("rows_mid"), "wl_class_counts_matrix": wl_counts("matrix"), "wl_whole_vs_subset_bytes": wl_whole_vs_subset,
    "wl_request_counters": lambda s, d: request_log(s, d), "wl_request_counters_long": lambda s, d: request_log(s, d, "rows_long"), "wl_request_counters_matrix": lambda s, d: request_log(s, d, "matrix"),
}
ORACLES |= {
    "whole_file_bytes": "select 'l_extendedprice' as variable, count(*) * 8 as bytes from lineitem",
    "wl_class_counts": f"select class, count(*) as queries, sum(hits)::bigint as hits from ({_CLASSED('rows_mid')}) group by 1",
    "wl_class_counts_matrix": f"select class, count(*) as queries, sum(hits)::bigint as hits from ({_CLASSED('matrix')}) group by 1",
    "wl_request_counters": log_sql("rows_mid", BL), "wl_request_counters_long": log_sql("rows_long", BL), "wl_request_counters_matrix": log_sql("matrix", BL),
    "wl_whole_vs_subset_bytes": f"select link, class, round(min(s), 4) as least, round(max(s), 4) as most, sum(hits * 8)::bigint as subset_bytes, sum(n * 8)::bigint as whole_bytes from (select *, ({_LT('n * 8 * 1000.0')} + n * 8 * 1000.0 / 5e8) / ({_LT('hits * 8 * 1000.0')} + hits * 8 * 1000.0 / 2.5e8 + 5) as s from ({_CLASSED('rows_mid')}), (select * from (values {', '.join(f'({chr(39)}{a}{chr(39)}, {b}::double, {c}::double)' for a, b, c in transfer.LINKS)}) as t(link, mbit, rtt))) group by 1, 2",
}


def region_difference(spark: SparkSession, sf: str) -> DataFrame:
    """Mean price of the same sizes and nations in two years, and their difference."""
    st = opened(spark, sf, "cube")
    ids = st.grid.with_ids(st.cells.select("pos", "block_id", "avg_price"))
    of = lambda a, z, name: ids.where((F.col("month") >= a) & (F.col("month") <= z) & F.col("avg_price").isNotNull()).groupBy("size", "nation").agg(F.sum(F.col("avg_price").cast("decimal(18,4)")).alias("s"), F.count("*").alias("c")).select("size", "nation", (F.col("s").cast("double") / F.col("c")).alias(name))
    return of(0, 11, "first").join(of(12, 23, "second"), ["size", "nation"]).withColumn("difference", F.col("second") - F.col("first"))


def frame_subset(spark: SparkSession, sf: str) -> DataFrame:
    """Frames of 100 events whose largest value exceeds the 99 % quantile."""
    e = opened(spark, sf, "series").cells
    at = ranked_values(e, "value", [99], 100)[0]
    frames = e.groupBy(F.floor(F.col("pos") / 100).alias("frame")).agg(F.count("*").alias("n"), F.max("value").alias("peak"))
    return frames.where(F.col("peak") > at).select("frame", "n", "peak")


# Worked examples on literal data.

_VALUES = (4, 1, 2, 2, 3, 4, 3, 1)
_SET = (1, 2, 3, 4, 5, 8, 10, 11, 22, 25, 28, 29, 31, 32, 35, 37, 38)


def fixture_bitmap_levels(spark: SparkSession, sf: str) -> DataFrame:
    """Set bits of eight values at the low level and in intervals of two values."""
    from gridsubset.index import build
    from gridsubset.index.binning import Bins
    from gridsubset.model.grid import Axis, Grid, addressed

    cells = addressed(spark.createDataFrame([(i, float(v)) for i, v in enumerate(_VALUES)], "pos long, v double"))
    bins = Bins((1.0, 2.0, 3.0, 4.0), True)
    low = build.low_level(Grid("eight", cells, (Axis("i", 8),), ("v",)), "v", bins)
    both = low.unionByName(build.interval_level(low, 2))
    at = both.select("level", "bin_id", "bm", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("bit"))
    from gridsubset.index.codec import test_bit

    return at.where(test_bit(F.col("bm"), F.col("bit").cast("long"))).select("level", "bin_id", "bit")


def _set(spark: SparkSession, block: int = 8) -> DataFrame:
    return spark.createDataFrame([(p,) for p in _SET], "pos long").withColumn("block_id", F.floor(F.col("pos") / block).cast("long"))


def fixture_split(spark: SparkSession, sf: str) -> DataFrame:
    counts = _set(spark).groupBy("block_id").agg(F.count("*").alias("n_ones"))
    return sg.split_balanced(counts, 2, 8).groupBy("stream_id").agg(F.sum("n_ones").alias("hits"))


QUERIES |= {
    "region_difference": region_difference, "frame_subset": frame_subset, "fixture_bitmap_levels": fixture_bitmap_levels,
    "fixture_segments": lambda s, d: _out(sg.merged(sg.islands(_set(s)), 8)), "fixture_split": fixture_split,
    "fixture_makespan": lambda s, d: transfer.makespan(s.createDataFrame([(0, i, 2.0, 3.0) for i in range(3)], "x int, i int, read_s double, send_s double"), ["x"], "i").select("sequential", "overlapped"),
}
_SETQ = f"(select unnest([{', '.join(map(str, _SET))}])::bigint as pos)"
_EIGHT = f"(select v, i - 1 as i from (select unnest([{', '.join(map(str, _VALUES))}]) as v, unnest(range(1, 9)) as i))"
ORACLES |= {
    "region_difference": f"select a.size, a.nation, first, second, second - first as difference from (select size, nation, sum(avg_price::decimal(18,4))::double / count(*) as first from ({CUBE_SQL}) where month < 12 and avg_price is not null group by 1, 2) a join (select size, nation, sum(avg_price::decimal(18,4))::double / count(*) as second from ({CUBE_SQL}) where month between 12 and 23 and avg_price is not null group by 1, 2) b on a.size = b.size and a.nation = b.nation",
    "frame_subset": "select event_id // 100 as frame, count(*) as n, max(value) as peak from events group by 1 having max(value) > (select min(value) filter (upto * 100 >= 99 * total) from (select value, sum(count(*)) over (order by value) as upto, sum(count(*)) over () as total from events group by 1))",
    "fixture_bitmap_levels": f"select 0 as level, v - 1 as bin_id, i::int as bit from {_EIGHT} union all select 1, (v - 1) // 2, i::int from {_EIGHT}",
    "fixture_segments": f"select min(pos) as start, count(*) as len from (select pos, pos - row_number() over (order by pos) as g from {_SETQ}) group by g",
    "fixture_split": f"select (pos >= 16)::int as stream_id, count(*) as hits from {_SETQ} group by 1",
    "fixture_makespan": "select 15.0::double as sequential, 11.0::double as overlapped",
}
