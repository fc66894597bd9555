"""Relational operators over the given tables with their SQL twins."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridsubset import ops
from gridsubset.model.address import prefix_sums, ranked
from gridsubset.tables import checkpoint_dir, table

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None):
    """Registers a function (tables, spark, folder) -> DataFrame under its name."""

    def put(f):
        def run(spark: SparkSession, sf: str) -> DataFrame:
            return f(lambda n: table(spark, sf, n), spark)

        QUERIES[f.__name__] = run
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def _scratch(spark: SparkSession) -> str:
    return f"{checkpoint_dir(spark)}/scratch-{uuid.uuid4().hex}"


D = "decimal(18,2)"
LI = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"


def money(c: str):
    return F.sum(F.col(c).cast(D))


# Scans and sinks


@query("select event_id, value from events where event_type = 'click' and value > 50")
def scan_parquet(t, spark):
    return t("events").where("event_type = 'click' and value > 50").select("event_id", "value")


def _round_trip(t, spark, fmt: str, write: dict, read: dict) -> DataFrame:
    df = t("orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority")
    path = _scratch(spark)
    df.write.format(fmt).options(**write).save(path)
    return spark.read.schema(df.schema).format(fmt).options(**read).load(path)


_ORD = "select o_orderkey, o_custkey, o_totalprice, o_orderpriority from orders"


@query(_ORD)
def scan_csv_roundtrip(t, spark):
    return _round_trip(t, spark, "csv", {"header": "true"}, {"header": "true"})


@query(_ORD)
def scan_json_roundtrip(t, spark):
    return _round_trip(t, spark, "json", {}, {})


@query(_ORD)
def scan_orc_roundtrip(t, spark):
    return _round_trip(t, spark, "orc", {}, {})


@query(None)
def scan_row_index(t, spark):
    return t("orders").select("_metadata.row_index", "o_orderkey")


@query("select o_orderkey % 8 as part, o_orderkey, o_totalprice from orders where o_orderkey % 8 in (2, 5)")
def sink_roundtrip(t, spark):
    path = _scratch(spark)
    df = t("orders").select((F.col("o_orderkey") % 8).alias("part"), "o_orderkey", "o_totalprice")
    df.repartition("part").sortWithinPartitions("o_orderkey").write.partitionBy("part").parquet(path)
    return spark.read.parquet(path).where("part in (2, 5)").select(F.col("part").cast("long").alias("part"), "o_orderkey", "o_totalprice")


# Projections and filters


@query("select o_orderkey, o_totalprice * 2 as twice, case when o_totalprice > 100000 then 'big' else 'small' end as size, o_custkey::varchar as cust from orders")
def project_expr(t, spark):
    return t("orders").select("o_orderkey", (F.col("o_totalprice") * 2).alias("twice"), F.when(F.col("o_totalprice") > 100000, "big").otherwise("small").alias("size"), F.col("o_custkey").cast("string").alias("cust"))


@query("select n_nationkey, n_name, n_regionkey from nation")
def project_struct(t, spark):
    return ops.flattened(t("nation").select("n_nationkey", F.struct("n_name", "n_regionkey").alias("s")), "s")


@query("select l_orderkey, l_quantity from lineitem where l_quantity > 45 and l_discount < 0.03 and l_returnflag = 'R'")
def filter_conj(t, spark):
    return t("lineitem").where((F.col("l_quantity") > 45) & (F.col("l_discount") < 0.03) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_quantity")


@query("select l_orderkey, l_quantity from lineitem where l_quantity = 1 or l_extendedprice > 100000 or not (l_tax > 0.0)")
def filter_disj(t, spark):
    return t("lineitem").where((F.col("l_quantity") == 1) | (F.col("l_extendedprice") > 100000) | ~(F.col("l_tax") > 0.0)).select("l_orderkey", "l_quantity")


@query("select p_partkey, p_size from part where p_size in (3, 7, 49) or p_retailprice between 950 and 1000")
def filter_in_between(t, spark):
    return t("part").where(F.col("p_size").isin(3, 7, 49) | F.col("p_retailprice").between(950, 1000)).select("p_partkey", "p_size")


@query("select d.doc_id, toxic is null as unknown from documents d left join labels l on d.doc_id = l.doc_id where quality is null or toxic is not distinct from 1")
def filter_null(t, spark):
    j = t("documents").select("doc_id").join(t("labels"), "doc_id", "left")
    return j.where(F.col("quality").isNull() | F.col("toxic").eqNullSafe(1)).select("doc_id", F.col("toxic").isNull().alias("unknown"))


@query("select c_custkey, c_name from customer where c_name like '%7_' or c_mktsegment like 'AUTO%'")
def filter_like(t, spark):
    return t("customer").where(F.col("c_name").like("%7_") | F.col("c_mktsegment").like("AUTO%")).select("c_custkey", "c_name")


# Joins


@query("select s_suppkey, n_name, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def join_coord_broadcast(t, spark):  # 25 nations and 5 regions, fixed
    n, r = t("nation"), t("region")
    return t("supplier").join(F.broadcast(n), F.col("s_nationkey") == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey).select("s_suppkey", "n_name", "r_name")


@query("select a.event_id, a.value, b.value as next_value from events a join events b on b.event_id = a.event_id + 1")
def join_pos_merge(t, spark):
    a, b = t("events").select("event_id", "value"), t("events").select((F.col("event_id") - 1).alias("event_id"), F.col("value").alias("next_value"))
    return a.join(b.hint("merge"), "event_id")


@query("select l_orderkey, l_linenumber, o_orderdate from lineitem join orders on l_orderkey = o_orderkey where o_totalprice > 200000")
def join_shuffle_hash(t, spark):
    o = t("orders").where("o_totalprice > 200000").select("o_orderkey", "o_orderdate")
    return t("lineitem").join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", "o_orderdate")


@query("select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def join_theta(t, spark):  # 25 rows a side, fixed
    n = t("nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.join(F.broadcast(b), (F.col("ra") == F.col("rb")) & (F.col("a") < F.col("b"))).select("a", "b")


_SPANS = "select s_suppkey as seg, s_suppkey * 97 % 9000 as lo, s_suppkey * 97 % 9000 + s_suppkey % 40 as hi from supplier"


def _spans(t):
    lo = F.col("s_suppkey") * 97 % 9000
    return t("supplier").select(F.col("s_suppkey").alias("seg"), lo.alias("lo"), (lo + F.col("s_suppkey") % 40).alias("hi"))


@query(f"select event_id, seg, value from events join ({_SPANS}) on event_id between lo and hi")
def join_range_segments(t, spark):
    return ops.range_join(t("events").select("event_id", "value"), _spans(t), "event_id", "lo", "hi", 64).select("event_id", "seg", "value")


@query(f"select a.seg as a, b.seg as b, greatest(a.lo, b.lo) as lo, least(a.hi, b.hi) as hi from ({_SPANS}) a join ({_SPANS}) b on a.lo <= b.hi and b.lo <= a.hi and a.seg < b.seg")
def join_overlap_segments(t, spark):
    a = _spans(t).select(F.col("seg").alias("a"), F.col("lo").alias("a_lo"), F.col("hi").alias("a_hi"))
    b = _spans(t).select(F.col("seg").alias("b"), F.col("lo").alias("b_lo"), F.col("hi").alias("b_hi"))
    return ops.overlap_join(a, b, ("a_lo", "a_hi"), ("b_lo", "b_hi"), 64).where("a < b").select("a", "b", "lo", "hi")


@query("select a.event_id, (select arg_max(b.event_id, (b.ts, b.event_id)) from events b where b.user_id = a.user_id and b.event_type = 'purchase' and b.ts <= a.ts) as last_purchase from events a where a.event_type = 'click'")
def join_asof_events(t, spark):
    e = t("events")
    clicks = e.where("event_type = 'click'").select("event_id", "user_id", "ts")
    bought = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("bought"))
    return ops.asof_join(clicks, bought, "ts", "ts", "user_id", "bought", "last_purchase").select("event_id", "last_purchase")


@query("select o_orderkey from orders where o_orderkey in (select l_orderkey from lineitem where l_quantity >= 49)")
def join_semi_points(t, spark):
    return t("orders").join(t("lineitem").where("l_quantity >= 49"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@query("select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
def join_anti_points(t, spark):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("select g.n, g.s, coalesce(c, 0) as c from (select n_nationkey as n, s from nation, (select unnest(range(1, 51)) as s)) g left join (select s_nationkey as n, p_size as s, count(*) as c from lineitem join supplier on l_suppkey = s_suppkey join part on l_partkey = p_partkey group by 1, 2) f on g.n = f.n and g.s = f.s")
def join_left_fill_cube(t, spark):
    grid = t("nation").select(F.col("n_nationkey").alias("n")).crossJoin(spark.range(1, 51).select(F.col("id").alias("s")))  # 25 by 50, fixed
    li = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    f = li.groupBy(F.col("s_nationkey").alias("n"), F.col("p_size").cast("long").alias("s")).agg(F.count("*").alias("c"))
    return grid.join(f, ["n", "s"], "left").select("n", "s", F.coalesce("c", F.lit(0)).alias("c"))


@query("select coalesce(a.doc_id, b.doc_id) as doc_id, n_chars, quality from documents a full join labels b on a.doc_id = b.doc_id")
def join_full_outer(t, spark):
    return t("documents").select("doc_id", "n_chars").join(t("labels").select("doc_id", "quality"), "doc_id", "full")


@query("select o_orderkey, c_name from orders right join customer on o_custkey = c_custkey and o_totalprice > 250000")
def join_right_outer(t, spark):
    return t("orders").where("o_totalprice > 250000").join(t("customer"), F.col("o_custkey") == F.col("c_custkey"), "right").select("o_orderkey", "c_name")


@query("select r_regionkey, n_nationkey from region, nation")
def join_cross_axes(t, spark):  # 5 by 25, fixed
    return t("region").select("r_regionkey").crossJoin(t("nation").select("n_nationkey"))


@query("select a.o_orderkey as a, b.o_orderkey as b from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderdate = b.o_orderdate and a.o_orderkey < b.o_orderkey")
def join_self(t, spark):
    o = t("orders").select("o_orderkey", "o_custkey", "o_orderdate")
    return o.withColumnRenamed("o_orderkey", "a").join(o.withColumnRenamed("o_orderkey", "b"), ["o_custkey", "o_orderdate"]).where("a < b").select("a", "b")


# Aggregates


@query("select event_id // 4096 as block, count(*) as n, min(value) as lo, max(value) as hi, sum(value::decimal(18,2))::double as total from events group by 1")
def agg_block_stats(t, spark):
    return t("events").groupBy(F.floor(F.col("event_id") / 4096).alias("block")).agg(F.count("*").alias("n"), F.min("value").alias("lo"), F.max("value").alias("hi"), money("value").cast("double").alias("total"))


@query("select n_regionkey, list(n_name order by n_name) as names from nation group by 1")
def agg_collect_axis(t, spark):
    return t("nation").groupBy("n_regionkey").agg(F.sort_array(F.collect_list("n_name")).alias("names"))


@query("select event_type, count(distinct user_id) as users, count(distinct value) as vals from events group by 1")
def agg_distinct(t, spark):
    return t("events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("value").alias("vals"))


@query("select l_returnflag, count(*) filter (l_quantity > 25) as many, sum(l_extendedprice::decimal(18,2)) filter (l_discount = 0.0)::double as full_price from lineitem group by 1")
def agg_filter_where(t, spark):
    return t("lineitem").groupBy("l_returnflag").agg(F.expr("count(*) filter (where l_quantity > 25)").alias("many"), F.expr("cast(sum(cast(l_extendedprice as decimal(18,2))) filter (where l_discount = 0.0) as double)").alias("full_price"))


@query("select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag), ())")
def agg_grouping_sets(t, spark):
    return t("lineitem").groupingSets([["l_returnflag", "l_linestatus"], ["l_returnflag"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


_CU = "(select r_name, year(l_shipdate)::int as y, l_linenumber::int as k from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"


def _cube_rows(t):
    j = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.select("r_name", F.year("l_shipdate").alias("y"), F.col("l_linenumber").cast("int").alias("k"))


@query(f"select r_name, y, count(*) as n, grouping(r_name, y)::bigint as g from {_CU} group by cube (r_name, y)")
def agg_cube_axes(t, spark):
    return _cube_rows(t).cube("r_name", "y").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("g"))


@query(f"select r_name, y, k, count(*) as n from {_CU} group by rollup (r_name, y, k)")
def agg_rollup_axes(t, spark):
    return _cube_rows(t).rollup("r_name", "y", "k").agg(F.count("*").alias("n"))


@query("select p_brand, count(*) filter (p_size <= 10) as s, count(*) filter (p_size > 10 and p_size <= 30) as m, count(*) filter (p_size > 30) as l from part group by 1")
def agg_pivot_layers(t, spark):
    layer = F.when(F.col("p_size") <= 10, "s").when(F.col("p_size") <= 30, "m").otherwise("l")
    return t("part").groupBy("p_brand", layer.alias("layer")).agg(F.count("*").alias("n")).groupBy("p_brand").pivot("layer", ["s", "m", "l"]).sum("n").na.fill(0)


@query("select l_orderkey, variable, value from (select l_orderkey, unnest(['quantity', 'discount', 'tax']) as variable, unnest([l_quantity, l_discount, l_tax]) as value from lineitem where l_linenumber = 1)")
def unpivot_variables(t, spark):
    df = t("lineitem").where("l_linenumber = 1").select("l_orderkey", F.col("l_quantity").alias("quantity"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"))
    return df.unpivot("l_orderkey", ["quantity", "discount", "tax"], "variable", "value")


@query("select event_type, count(distinct user_id % 4096) as n from events group by 1")
def agg_bitmap_count(t, spark):
    return t("events").groupBy("event_type").agg(F.bitmap_count(F.bitmap_construct_agg(F.col("user_id") % 4096)).alias("n"))


@query("select count(*) filter (c = 5) as every, count(*) as some from (select user_id % 4096 as u, count(distinct event_type) as c from events group by 1)")
def agg_bitmap_or_and(t, spark):
    m = t("events").groupBy("event_type").agg(F.bitmap_construct_agg(F.col("user_id") % 4096).alias("bm"))
    return m.agg(F.bitmap_count(F.bitmap_and_agg("bm")).alias("every"), F.bitmap_count(F.bitmap_or_agg("bm")).alias("some"))


@query("select round(regr_slope(l_extendedprice, l_quantity), 4) as slope, round(regr_intercept(l_extendedprice, l_quantity), 2) as intercept, round(corr(l_extendedprice, l_quantity), 8) as corr, round(stddev_samp(l_extendedprice), 3) as sd from lineitem")
def agg_regression(t, spark):
    y, x = F.col("l_extendedprice"), F.col("l_quantity")
    return t("lineitem").agg(F.round(F.regr_slope(y, x), 4).alias("slope"), F.round(F.regr_intercept(y, x), 2).alias("intercept"), F.round(F.corr(y, x), 8).alias("corr"), F.round(F.stddev_samp(y), 3).alias("sd"))


@query("select least(greatest(floor(value / 50) + 1, 0), 11)::bigint as bucket, count(*) as n from events group by 1")
def agg_histogram(t, spark):
    return t("events").groupBy(ops.bucketed(F.col("value"), 0.0, 500.0, 10).alias("bucket")).agg(F.count("*").alias("n"))


@query("select event_type, quantile_cont(value, 0.5) as median, quantile_cont(value, 0.9) as p90 from events group by 1")
def agg_percentile(t, spark):
    return t("events").groupBy("event_type").agg(F.percentile("value", F.lit(0.5)).alias("median"), F.percentile("value", F.lit(0.9)).alias("p90"))


@query("select count(distinct user_id) as exact, true as within from events")
def agg_approx_distinct(t, spark):
    return t("events").agg(F.countDistinct("user_id").alias("exact"), F.approx_count_distinct("user_id", 0.02).alias("a")).select("exact", (F.abs(F.col("a") / F.col("exact") - 1) < 0.05).alias("within"))


@query("select count(*) as n, true as within from events")
def agg_approx_percentile(t, spark):
    x = t("events").agg(F.count("*").alias("n"), F.percentile("value", F.lit(0.9)).alias("e"), F.percentile_approx("value", 0.9, 10000).alias("a"))
    return x.select("n", (F.abs(F.col("a") / F.col("e") - 1) < 0.02).alias("within"))


# Windows


@query("select o_orderkey, (row_number() over w)::int as rn, (rank() over (partition by o_custkey order by o_orderdate))::int as rk, (dense_rank() over (partition by o_custkey order by o_orderdate))::int as dr, round(percent_rank() over (partition by o_custkey order by o_orderdate), 9) as pr from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
def win_rank(t, spark):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate")
    return t("orders").select("o_orderkey", F.row_number().over(w.orderBy("o_orderdate", "o_orderkey")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@query("select p_partkey, (ntile(4) over (partition by p_brand order by p_retailprice, p_partkey))::int as q from part")
def win_ntile(t, spark):
    return t("part").select("p_partkey", F.ntile(4).over(W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("q"))


@query("select event_id, event_id - lag(event_id) over w as gap, lead(value) over w as next_value, first_value(value) over w as first, nth_value(value, 2) over (partition by user_id order by event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by event_id)")
def win_lag_gap(t, spark):
    w = W.partitionBy("user_id").orderBy("event_id")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return t("events").select("event_id", (F.col("event_id") - F.lag("event_id").over(w)).alias("gap"), F.lead("value").over(w).alias("next_value"), F.first("value").over(w).alias("first"), F.nth_value("value", 2).over(whole).alias("second"))


@query("select block, min(event_id) as lo, max(event_id) as hi from (select event_id // 4096 as block, event_id, event_id - row_number() over (partition by event_id // 4096 order by event_id) as g from events where value < 20) group by block, g")
def win_islands(t, spark):
    e = t("events").where("value < 20").select("event_id", F.floor(F.col("event_id") / 4096).alias("block"))
    g = e.withColumn("g", F.col("event_id") - F.row_number().over(W.partitionBy("block").orderBy("event_id")))
    return g.groupBy("block", "g").agg(F.min("event_id").alias("lo"), F.max("event_id").alias("hi")).drop("g")


@query("select user_id, event_id, count(*) over (partition by user_id order by event_id rows unbounded preceding) as upto from events where value > 30")
def win_prefix_ones(t, spark):
    return t("events").where("value > 30").select("user_id", "event_id", F.count("*").over(W.partitionBy("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, 0)).alias("upto"))


@query("select event_id, coalesce(sum(user_id) over (order by event_id rows between unbounded preceding and 1 preceding), 0)::bigint as before from events")
def win_prefix_two_level(t, spark):
    return prefix_sums(t("events").select("event_id", "user_id"), "event_id", "user_id", 500).select("event_id", "before")


@query(f"select row_number() over (order by o_orderdate, o_orderkey) - 1 as pos, o_orderkey from orders")
def win_rank_two_level(t, spark):
    return ranked(t("orders").select("o_orderdate", "o_orderkey"), ["o_orderdate", "o_orderkey"]).select("pos", "o_orderkey")


@query("select event_id, sum(value::decimal(18,2)) over (partition by user_id order by event_id rows between 2 preceding and 2 following)::double as s from events")
def win_moving_avg(t, spark):
    return t("events").select("event_id", F.sum(F.col("value").cast(D)).over(W.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 2)).cast("double").alias("s"))


@query("select event_id, count(*) over (partition by user_id order by epoch_us(ts) // 1000000 range between 3600 preceding and current row) as n from events")
def win_range_time(t, spark):
    sec = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)
    return t("events").withColumn("sec", sec).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)).alias("n"))


# Order, top k, sets, subqueries


@query("select p_partkey, p_size, (row_number() over (order by p_size desc, p_retailprice, p_partkey))::int as r from part order by r limit 50")
def sort_multi(t, spark):
    top = t("part").orderBy(F.desc("p_size"), "p_retailprice", "p_partkey").limit(50)
    return top.select("p_partkey", "p_size", F.row_number().over(W.orderBy(F.desc("p_size"), "p_retailprice", "p_partkey")).alias("r"))  # 50 rows


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 10")
def sort_limit(t, spark):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20)


@query("select block, event_id, value from (select event_id // 4096 as block, event_id, value, row_number() over (partition by event_id // 4096 order by value desc, event_id) as r from events) where r <= 5")
def topk_per_block(t, spark):
    e = t("events").select(F.floor(F.col("event_id") / 4096).alias("block"), "event_id", "value")
    return e.withColumn("r", F.row_number().over(W.partitionBy("block").orderBy(F.desc("value"), "event_id"))).where("r <= 5").drop("r")


_A, _B = "select event_id as pos from events where value < 30", "select event_id as pos from events where event_type = 'view'"


def _sets(t):
    e = t("events").select(F.col("event_id").alias("pos"), "value", "event_type")
    return e.where("value < 30").select("pos"), e.where("event_type = 'view'").select("pos")


@query(f"{_A} union {_B}")
def set_union_points(t, spark):
    a, b = _sets(t)
    return a.union(b).distinct()


@query(f"{_A} intersect {_B}")
def set_intersect_points(t, spark):
    a, b = _sets(t)
    return a.intersect(b)


@query(f"{_A} except {_B}")
def set_except_points(t, spark):
    a, b = _sets(t)
    return a.subtract(b)


@query("select user_id from events where value < 30 intersect all select user_id from events where event_type = 'view'")
def set_intersect_all(t, spark):
    e = t("events")
    return e.where("value < 30").select("user_id").intersectAll(e.where("event_type = 'view'").select("user_id"))


@query("select user_id from events where value < 30 except all select user_id from events where event_type = 'view'")
def set_except_all(t, spark):
    e = t("events")
    return e.where("value < 30").select("user_id").exceptAll(e.where("event_type = 'view'").select("user_id"))


@query("select event_id, value from events where value > (select 3 * quantile_cont(value, 0.5) from events)")
def sub_scalar_threshold(t, spark):
    e = t("events")
    e.createOrReplaceTempView("__events")
    return spark.sql("select event_id, value from __events where value > (select 3 * percentile(value, 0.5) from __events)")


@query("select s_suppkey from supplier where exists (select 1 from nation join region on n_regionkey = r_regionkey where n_nationkey = s_nationkey and r_name = 'EUROPE')")
def sub_exists_region(t, spark):
    for n in ("supplier", "nation", "region"):
        t(n).createOrReplaceTempView(f"__{n}")
    return spark.sql("select s_suppkey from __supplier where exists (select 1 from __nation join __region on n_regionkey = r_regionkey where n_nationkey = s_nationkey and r_name = 'EUROPE')")


@query("select p_partkey from part p where p_retailprice > (select avg(p_retailprice::decimal(18,2))::double from part q where q.p_brand = p.p_brand) + 100")
def sub_correlated(t, spark):
    t("part").createOrReplaceTempView("__part")
    return spark.sql("select p_partkey from __part p where p_retailprice > (select cast(sum(cast(p_retailprice as decimal(18,2))) as double) / count(*) from __part q where q.p_brand = p.p_brand) + 100")


# Scalars


@query("select c_custkey, upper(c_mktsegment) as u, substring(c_name, 1, 4) as head, length(c_name) as n, concat_ws('/', c_mktsegment, c_nationkey::varchar) as path, lpad(c_custkey::varchar, 8, '0') as padded, regexp_replace(c_name, '[0-9]+', '#') as masked, string_split(c_name, '#')[1] as first, trim('  ' || c_mktsegment || ' ') as trimmed from customer")
def fn_string(t, spark):
    c = F.col
    return t("customer").select("c_custkey", F.upper("c_mktsegment").alias("u"), F.substring("c_name", 1, 4).alias("head"), F.length("c_name").cast("long").alias("n"), F.concat_ws("/", "c_mktsegment", c("c_nationkey").cast("string")).alias("path"), F.lpad(c("c_custkey").cast("string"), 8, "0").alias("padded"), F.regexp_replace("c_name", "[0-9]+", "#").alias("masked"), F.get(F.split("c_name", "#"), 0).alias("first"), F.trim(F.concat(F.lit("  "), "c_mktsegment", F.lit(" "))).alias("trimmed"))


@query("select page_id, regexp_extract(url, '^([a-z]+)://', 1) as protocol, regexp_extract(url, '://([^/]+)', 1) as host, regexp_extract(url, '://[^/]+([^?#]*)', 1) as path from pages")
def fn_url_request(t, spark):
    p = lambda k: F.parse_url("url", F.lit(k))
    return t("pages").select("page_id", p("PROTOCOL").alias("protocol"), p("HOST").alias("host"), p("PATH").alias("path"))


@query("select o_orderkey, date_trunc('month', o_orderdate)::timestamp as m, date_diff('day', '1995-01-01'::date, o_orderdate::date)::int as d, quarter(o_orderdate)::int as q, o_orderdate + interval 40 day as later, dayofyear(o_orderdate)::int as doy from orders")
def fn_date(t, spark):
    o = F.col("o_orderdate")
    return t("orders").select("o_orderkey", F.date_trunc("month", o).cast("timestamp_ntz").alias("m"), F.datediff(o, F.lit("1995-01-01").cast("date")).alias("d"), F.quarter(o).alias("q"), (o + F.expr("interval 40 days")).alias("later"), F.dayofyear(o).alias("doy"))


@query("select event_id, event_id // 1250 as a, (event_id // 25) % 50 as b, event_id % 25 as c, floor(value)::bigint as f, greatest(event_id, user_id) as g, least(event_id, user_id) as l, round(value::decimal(18,2), 1)::double as r from events")
def fn_math_address(t, spark):
    e, v = F.col("event_id"), F.col("value")
    return t("events").select("event_id", F.floor(e / 1250).alias("a"), F.pmod(F.floor(e / 25), F.lit(50)).alias("b"), F.pmod(e, F.lit(25)).alias("c"), F.floor(v).alias("f"), F.greatest("event_id", "user_id").alias("g"), F.least("event_id", "user_id").alias("l"), F.round(v.cast("decimal(18,2)"), 1).cast("double").alias("r"))


@query("select event_id, (event_id >> 3) & 1 as b3, bit_count(event_id)::int as ones, (event_id << 2)::bigint as left2, upper(to_hex(event_id)) as hex from events")
def fn_bits(t, spark):
    e = F.col("event_id")
    return t("events").select("event_id", F.getbit(e, F.lit(3)).cast("long").alias("b3"), F.bit_count(e).alias("ones"), F.shiftleft(e, 2).alias("left2"), F.hex(e).alias("hex"))


@query("select vec_id, i - 1 as i, embedding[i]::double as x from (select vec_id, embedding, unnest(range(1, 65)) as i from embeddings)")
def fn_array_matrix(t, spark):
    return t("embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x")).select("vec_id", F.col("i").cast("long").alias("i"), F.col("x").cast("double").alias("x"))


@query("select vec_id, len(list_filter(embedding, lambda x: x > 0))::int as positive, list_max(embedding[1:8])::double as top8, list_transform(embedding[1:3], lambda x: x::double * 2) as twice, list_sort(embedding[1:4])[1]::double as least4 from embeddings")
def fn_array_hof(t, spark):
    e = F.col("embedding")
    return t("embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.array_max(F.slice(e, 1, 8)).cast("double").alias("top8"), F.transform(F.slice(e, 1, 3), lambda x: x.cast("double") * 2).alias("twice"), F.get(F.array_sort(F.slice(e, 1, 4)), 0).cast("double").alias("least4"))


@query("select s_suppkey, n_name as name from supplier join nation on s_nationkey = n_nationkey")
def fn_map_coords(t, spark):
    m = t("nation").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m"))  # 25 entries
    return t("supplier").join(F.broadcast(m)).select("s_suppkey", F.element_at("m", F.col("s_nationkey")).alias("name"))


@query("select event_id, json_extract_string(props, '$.k') as k, json_extract_string(props, '$.k') as k2 from events")
def fn_json_props(t, spark):
    return t("events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", T.StructType([T.StructField("k", T.StringType())]))["k"].alias("k2"))


# Batch twins of the streaming operators


@query("select time_bucket(interval '1 hour', ts) as start, event_type, count(*) as n, sum(value::decimal(18,2))::double as total from events group by 1, 2")
def win_tumbling(t, spark):
    g = t("events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"), money("value").cast("double").alias("total"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "total")


@query("select s as start, count(*) as n from (select unnest([b, b - interval 30 minute]) as s from (select time_bucket(interval '30 minutes', ts) as b from events)) group by 1")
def win_sliding(t, spark):
    return t("events").groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("select user_id, min(ts) as first, max(ts) + interval 2 hour as until, count(*) as n from (select *, sum(o) over (partition by user_id order by ts, event_id) as g from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 2 hour then 0 else 1 end as o from events)) group by user_id, g")
def win_session(t, spark):
    g = t("events").groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("first"), F.col("w.end").cast("timestamp_ntz").alias("until"), "n")


@query("select user_id, event_type, min(ts) as first, count(*) as n from events group by 1, 2")
def stream_dedup(t, spark):
    return t("events").groupBy("user_id", "event_type").agg(F.min("ts").alias("first"), F.count("*").alias("n"))


@query("select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 6 hour")
def stream_interval_join(t, spark):
    e = t("events").select("event_id", "user_id", "ts", "event_type")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"))
    return a.join(b, "user_id").where("tb >= ta and tb <= ta + interval 6 hours").select("a", "b")


@query("select event_id // 4096 as block_id, least(floor(value / 50), 9)::int as bin_id, count(*) as n from events group by 1, 2")
def stream_index_counts(t, spark):
    from gridsubset.streaming import ingest

    return ingest.counts(ingest.vectors(t("events")))
