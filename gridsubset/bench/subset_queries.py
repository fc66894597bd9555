"""Subset queries through the index, with direct filters as their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset import access, service
from gridsubset.index import build, codec
from gridsubset.index.blocks import prune_blocks, super_blocks
from gridsubset.index.dims import coord_ids, dim_bits, id_ranges
from gridsubset.index.evaluate import edge_bits, evaluate, selectivity, value_bits, vectors
from gridsubset.model.testgrids import CUBE_SQL, rows_sql
from gridsubset.query.ast import And, Coord, Dim, Not, Or, Value
from gridsubset.query.parser import parse_where
from gridsubset.store import opened

INF = float("inf")
SERIES = "select event_id as pos, value, ts, event_type from events"
ORDER = "select o_orderkey as pos, o_totalprice, o_orderdate, o_orderpriority from orders"
MID = f"({rows_sql('rows_mid')})"
LONG = f"({rows_sql('rows_long')})"
SHORT = f"({rows_sql('rows_short')})"
BL = 4096


def _rows(st, node, *cols: str) -> DataFrame:
    return access.points(st, evaluate(st, node)).select("pos", *cols)


def _subset(grid: str, node, *cols: str):
    return lambda spark, sf: _rows(opened(spark, sf, grid), node, *cols)


def _text(grid: str, where: str, *cols: str):
    def q(spark: SparkSession, sf: str) -> DataFrame:
        st = opened(spark, sf, grid)
        return _rows(st, parse_where(where, st.grid), *cols)

    return q


QUERIES = {
    "subset_value": _subset("series", Value("value", 20.0, 80.0), "value"),
    "subset_dim": _subset("cube", And((Dim("month", 10, 30), Dim("size", 5, 9))), "avg_price", "n"),
    "subset_coord_time": _subset("series", Coord("ts", "coord >= timestamp_ntz'2024-01-05 00:00:00' and coord < timestamp_ntz'2024-01-12 00:00:00'"), "value"),
    "subset_coord_unsorted": _subset("orders", Coord("o_orderdate", "coord between timestamp_ntz'1996-03-01 00:00:00' and timestamp_ntz'1996-04-30 00:00:00'"), "o_totalprice"),
    "subset_mixed_and": _subset("series", And((Value("value", 10.0, 100.0, False, True), Coord("ts", "coord >= timestamp_ntz'2024-01-05 00:00:00' and coord < timestamp_ntz'2024-01-20 00:00:00'"))), "value"),
    "subset_mixed_or": _subset("series", Or((Value("value", lo=200.0), Dim("event", 100, 400), Coord("event_type", "coord = 'purchase'"))), "value"),
    "subset_not": _subset("series", And((Not(Value("value", 5.0, 150.0)), Not(Dim("event", 0, 499)))), "value"),
    "subset_in_list": _text("rows_mid", "l_quantity in (1, 7, 33) and l_discount <> 0.05", "l_quantity", "l_discount"),
    "subset_region_layer_value": _text("cube", "region_name = 'ASIA' and part_size <= 10 and avg_price > 1200", "avg_price"),
    "subset_region_layer_value_deep": _text("cube", "region_name in ('ASIA', 'EUROPE') and part_size > 40 and avg_price > 1200", "avg_price"),
    "subset_two_variables": _subset("rows_mid", And((Value("l_quantity", 10, 20), Value("l_extendedprice", 15_000, 60_000))), "l_quantity", "l_extendedprice"),
    "subset_nulls_cube": _text("cube", "not (avg_price between 1000 and 60000)", "avg_price"),
    "subset_matrix_label": _text("matrix", "label in (2, 3) and component < 4 and embedding > 0", "embedding"),
    "subset_ragged_turns": _text("conversations", "turn >= 1 and chars between 50 and 400", "chars"),
    "subset_docs_group": _text("docs", "lang = 'de' and source in ('src1', 'src2', 'src3') and n_chars > 500", "n_chars"),
    "subset_docs_labelled": _text("docs", "quality = 0 and n_chars < 3000", "n_chars", "quality"),
}
QUERIES["subset_pages_host"] = _text("pages", "host = 'tiontion.example.net' and chars between 2000 and 6000", "chars")

ORACLES = {
    "subset_value": f"select pos, value from ({SERIES}) where value between 20 and 80",
    "subset_dim": f"select pos, avg_price, n from ({CUBE_SQL}) where month between 10 and 30 and size between 5 and 9",
    "subset_coord_time": f"select pos, value from ({SERIES}) where ts >= '2024-01-05' and ts < '2024-01-12'",
    "subset_coord_unsorted": f"select pos, o_totalprice from ({ORDER}) where o_orderdate between '1996-03-01' and '1996-04-30'",
    "subset_mixed_and": f"select pos, value from ({SERIES}) where value > 10 and value <= 100 and ts >= '2024-01-05' and ts < '2024-01-20'",
    "subset_mixed_or": f"select pos, value from ({SERIES}) where value >= 200 or pos between 100 and 400 or event_type = 'purchase'",
    "subset_not": f"select pos, value from ({SERIES}) where not (value between 5 and 150) and not (pos between 0 and 499)",
    "subset_in_list": f"select pos, l_quantity, l_discount from {MID} where l_quantity in (1, 7, 33) and l_discount <> 0.05",
    "subset_region_layer_value": f"select pos, avg_price from ({CUBE_SQL}) join nation on nation = n_nationkey join region on n_regionkey = r_regionkey where r_name = 'ASIA' and size + 1 <= 10 and avg_price > 1200",
    "subset_region_layer_value_deep": f"select pos, avg_price from ({CUBE_SQL}) join nation on nation = n_nationkey join region on n_regionkey = r_regionkey where r_name in ('ASIA', 'EUROPE') and size + 1 > 40 and avg_price > 1200",
    "subset_two_variables": f"select pos, l_quantity, l_extendedprice from {MID} where l_quantity between 10 and 20 and l_extendedprice between 15000 and 60000",
    "subset_nulls_cube": f"select pos, avg_price from ({CUBE_SQL}) where not (avg_price between 1000 and 60000)",
    "subset_matrix_label": "select vec_id * 64 + i - 1 as pos, embedding[i]::double as embedding from (select vec_id, label, embedding, unnest(range(1, 65)) as i from embeddings) where label in (2, 3) and i <= 4 and embedding[i] > 0",
    "subset_ragged_turns": "select pos, chars from (select conv_id * 8 + turn as pos, max(length(text))::double as chars from conversations where turn >= 1 group by 1) where chars between 50 and 400",
    "subset_docs_group": "select doc_id as pos, n_chars::double as n_chars from documents where lang = 'de' and source in ('src1', 'src2', 'src3') and n_chars > 500",
    "subset_docs_labelled": "select doc_id as pos, n_chars::double as n_chars, quality::double as quality from documents join labels using (doc_id) where quality = 0 and n_chars < 3000",
    "subset_pages_host": "select page_id as pos, length(html)::double as chars from pages where regexp_extract(url, '://([^/]+)', 1) = 'tiontion.example.net' and length(html) between 2000 and 6000",
}


def subset_sql_text(spark: SparkSession, sf: str) -> DataFrame:
    return service.sql(opened(spark, sf, "series"), "SELECT pos, value FROM series WHERE value BETWEEN 30 AND 60 OR (event >= 9000 AND value < 3)")


def subset_request_uri(spark: SparkSession, sf: str) -> DataFrame:
    uri = "grid://server/data/rows_mid?kind=retrieve&sql=SELECT+pos%2C+l_tax+FROM+rows_mid+WHERE+l_tax+%3E%3D+0.07+AND+l_quantity+%3C+5&dest=/out"
    return service.retrieve(uri, lambda path: opened(spark, sf, path.rsplit("/", 1)[-1]))


QUERIES |= {"subset_sql_text": subset_sql_text, "subset_request_uri": subset_request_uri}
ORACLES |= {
    "subset_sql_text": f"select pos, value from ({SERIES}) where value between 30 and 60 or (pos >= 9000 and value < 3)",
    "subset_request_uri": f"select pos, l_tax from {MID} where l_tax >= 0.07 and l_quantity < 5",
}

# The index itself.

WIDTH_BINS = [0.0, 10.0, 20.0, 40.0, 80.0, 160.0, 320.0, 640.0]
_CASE = "case " + " ".join(f"when value >= {e} then {i}" for i, e in reversed(list(enumerate(WIDTH_BINS[:-1])))) + " else 0 end"


def _series_low(spark: SparkSession, sf: str) -> tuple:
    from gridsubset.index.binning import explicit

    st, bins = opened(spark, sf, "series"), explicit(WIDTH_BINS)
    return st, bins, build.low_level(st.grid, "value", bins)


def _ones(df: DataFrame) -> DataFrame:
    return df.select("block_id", "bin_id", F.col("n_ones").cast("long").alias("n_ones"))


QUERIES |= {
    "index_low_counts": lambda spark, sf: _ones(build.low_level(opened(spark, sf, "rows_mid").grid, "l_quantity", opened(spark, sf, "rows_mid").bins["l_quantity"])),
    "index_binned_counts": lambda spark, sf: _ones(_series_low(spark, sf)[2]),
    "index_interval_level": lambda spark, sf: _ones(build.interval_level(_series_low(spark, sf)[2], 2)),
    "index_range_level": lambda spark, sf: (lambda x: _ones(build.range_level(x[2], x[1], 2)))(_series_low(spark, sf)),
}
ORACLES |= {
    "index_low_counts": f"select pos // {BL} as block_id, (dense_rank() over (order by l_quantity) - 1)::int as bin_id, count(*) as n_ones from {MID} group by pos // {BL}, l_quantity",
    "index_binned_counts": f"select pos // {BL} as block_id, {_CASE} as bin_id, count(*) as n_ones from ({SERIES}) group by 1, 2",
    "index_interval_level": f"select pos // {BL} as block_id, ({_CASE}) // 2 as bin_id, count(*) as n_ones from ({SERIES}) group by 1, 2",
    "index_range_level": f"select * from (select block_id, k::int as bin_id, count(*) as n_ones from (select pos // {BL} as block_id, ({_CASE}) // 2 as g from ({SERIES})), (select unnest(range(4)) as k) where g <= k group by 1, 2)",
}


def index_equal_depth_edges(spark: SparkSession, sf: str) -> DataFrame:
    from gridsubset.index.binning import equal_depth

    bins = equal_depth(opened(spark, sf, "series").cells, "value", 8, exact=True)
    return spark.createDataFrame([(i, round(e, 9)) for i, e in enumerate(bins.edges)], "edge int, at double")


def index_equal_width_counts(spark: SparkSession, sf: str) -> DataFrame:
    from gridsubset.index.binning import equal_width

    st = opened(spark, sf, "orders")
    low = build.low_level(st.grid, "o_totalprice", equal_width(st.cells, "o_totalprice", 16))
    return low.groupBy("bin_id").agg(F.sum("n_ones").cast("long").alias("n"))


def index_digits_counts(spark: SparkSession, sf: str) -> DataFrame:
    from gridsubset.index.binning import digits

    st = opened(spark, sf, "rows_mid")
    b = digits(st.cells, "l_tax", 2)
    low = build.low_level(st.grid, "l_tax", b)
    return low.join(b.table(spark), "bin_id").groupBy(F.round("lo", 2).alias("lo")).agg(F.sum("n_ones").cast("long").alias("n"))


def index_multilevel_probe(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors read with both levels and with the low one alone, and the hits of either."""
    st = opened(spark, sf, "rows_long")
    p = Value("l_quantity", 3, 44)
    whole, _ = st.bins["l_quantity"].probe(p.lo, p.hi)
    hits = lambda multi: value_bits(st, p, multilevel=multi).agg(F.sum(F.bitmap_count("bm")).cast("long")).first()[0]
    return spark.createDataFrame([(len(vectors(whole, st.bins["l_quantity"].count)), len(whole), hits(True), hits(False))], "vectors_two_levels long, vectors_low long, hits long, hits_low long")


def index_edge_candidates(spark: SparkSession, sf: str) -> DataFrame:
    """Rows of end bins in range after the look at values, and hits of the outer and inner answers."""
    st, bins, low = _series_low(spark, sf)
    from dataclasses import replace

    own = replace(st, bins={"value": bins}, index=low.unionByName(build.interval_level(low)))
    p = Value("value", 15.0, 100.0)
    total = lambda df: df.agg(F.coalesce(F.sum(F.bitmap_count("bm")), F.lit(0)).cast("long")).first()[0]
    _, part = bins.probe(p.lo, p.hi)
    row = (total(edge_bits(own, p, part)), total(value_bits(own, p, "outer")), total(value_bits(own, p, "inner")), total(value_bits(own, p)))
    return spark.createDataFrame([row], "edge_hits long, outer_hits long, inner_hits long, exact_hits long")


def index_runs(spark: SparkSession, sf: str) -> DataFrame:
    low = _series_low(spark, sf)[2].withColumn("block_id", F.col("bin_id").cast("long") * 1_000_000 + F.col("block_id"))
    return codec.run_rows(low, 0).groupBy(F.floor(F.col("block_id") / 1_000_000).alias("bin_id")).agg(F.count("*").alias("runs"), F.sum("len").alias("ones"))


def index_rle_size(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes of run pairs (4 each) per bin."""
    return index_runs(spark, sf).select("bin_id", (F.col("runs") * 4).alias("run_bytes"))


def index_dense_size(spark: SparkSession, sf: str) -> DataFrame:
    st, bins, low = _series_low(spark, sf)
    return build.size_report(low, st.grid.size, bins.count).select("variable", F.col("level").cast("long").alias("level"), "vectors", F.col("ones").cast("long").alias("ones"), F.col("stored_bytes").cast("long").alias("stored_bytes"), "plain_bits", "data_bytes")


def index_encoding_sizes(spark: SparkSession, sf: str) -> DataFrame:
    e = codec.encoded(opened(spark, sf, "rows_mid").index.where("variable = 'l_extendedprice' and level = 0").select("bin_id", "block_id", "n_ones", "bm"))
    return e.groupBy("encoding").agg(F.count("*").alias("vectors"), F.sum("n_ones").cast("long").alias("ones"), F.sum(F.length("bm")).cast("long").alias("bytes"))


def index_dim_bits(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "cube")
    return codec.positions(dim_bits(spark, st.grid, "nation", [(3, 5), (20, 20)]), BL).select("pos")


def index_coord_ids(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "orders")
    return id_ranges(coord_ids(st.grid, "o_orderdate", "coord < timestamp_ntz'1996-02-01 00:00:00'"))


def index_block_catalog(spark: SparkSession, sf: str) -> DataFrame:
    return build.block_catalog(opened(spark, sf, "cube").grid, "avg_price")


def _touch(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "rows_long")
    return evaluate(st, Value("l_extendedprice", hi=5000.0), parallelism=4)


QUERIES |= {
    "index_equal_depth_edges": index_equal_depth_edges, "index_equal_width_counts": index_equal_width_counts, "index_digits_counts": index_digits_counts,
    "index_multilevel_probe": index_multilevel_probe, "index_edge_candidates": index_edge_candidates, "index_runs": index_runs, "index_rle_size": index_rle_size,
    "index_dense_size": index_dense_size, "index_encoding_sizes": index_encoding_sizes, "index_dim_bits": index_dim_bits, "index_coord_ids": index_coord_ids, "index_block_catalog": index_block_catalog,
    "index_block_touched": lambda spark, sf: _touch(spark, sf).select("block_id", F.col("n_ones").cast("long").alias("n_ones")),
    "index_block_skipped": lambda spark, sf: spark.range(opened(spark, sf, "rows_long").grid.blocks).select(F.col("id").alias("block_id")).join(_touch(spark, sf), "block_id", "left_anti"),
    "index_selectivity": lambda spark, sf: selectivity(evaluate(opened(spark, sf, "series"), Value("value", hi=25.0)), opened(spark, sf, "series").grid.size).withColumn("fraction", F.round("fraction", 9)),
}
_RUNS = f"select {_CASE} as bin_id, pos // {BL} as block_id, pos from ({SERIES})"
ORACLES |= {
    "index_equal_depth_edges": "select (row_number() over (order by q) - 1)::int as edge, round(q, 9) as at from (select distinct unnest(quantile_cont(value, [0, 0.125, 0.25, 0.375, 0.5, 0.625, 0.75, 0.875, 1])) as q from events)",
    "index_equal_width_counts": "select least(floor((o_totalprice - lo) / ((hi - lo) / 16)), 15)::int as bin_id, count(*) as n from orders, (select min(o_totalprice) as lo, max(o_totalprice) as hi from orders) group by 1",
    "index_digits_counts": "select round(l_tax, 2) as lo, count(*) as n from lineitem group by 1",
    "index_multilevel_probe": "select (select count(*) from (select b // 8 as g, count(*) as c from (select unnest(range(2, 44)) as b) group by 1) where c = 8) + (select sum(c) from (select b // 8 as g, count(*) as c from (select unnest(range(2, 44)) as b) group by 1) where c < 8)::bigint as vectors_two_levels, 42::bigint as vectors_low, count(*) as hits, count(*) as hits_low from lineitem where l_quantity between 3 and 44",
    "index_edge_candidates": "select count(*) filter (value >= 15 and value < 20 or value >= 80 and value <= 100) as edge_hits, count(*) filter (value >= 10 and value < 160) as outer_hits, count(*) filter (value >= 20 and value < 80) as inner_hits, count(*) filter (value between 15 and 100) as exact_hits from events",
    "index_runs": f"select bin_id::bigint as bin_id, count(*) as runs, sum(n)::bigint as ones from (select bin_id, block_id, pos - rn as g, count(*) as n from (select *, row_number() over (partition by bin_id, block_id order by pos) as rn from ({_RUNS})) group by 1, 2, 3) group by 1",
    "index_rle_size": f"select bin_id::bigint as bin_id, count(*) * 4 as run_bytes from (select bin_id, block_id, pos - rn as g from (select *, row_number() over (partition by bin_id, block_id order by pos) as rn from ({_RUNS})) group by 1, 2, 3) group by 1",
    "index_dense_size": f"select 'value' as variable, 0::bigint as level, count(*) as vectors, sum(n)::bigint as ones, count(*) * 4096 as stored_bytes, sum(n)::bigint * 7 as plain_bits, sum(n)::bigint * 8 as data_bytes from (select {_CASE}, pos // {BL}, count(*) as n from ({SERIES}) group by 1, 2)",
    "index_dim_bits": f"select pos from ({CUBE_SQL}) where nation between 3 and 5 or nation = 20",
    "index_coord_ids": "select min(pos) as lo, max(pos) as hi from (select pos, pos - row_number() over (order by pos) as g from (select o_orderkey as pos from orders where o_orderdate < '1996-02-01')) group by g",
    "index_block_catalog": f"select pos // {BL} as block_id, min(month) as month_lo, max(month) as month_hi, min(size) as size_lo, max(size) as size_hi, min(nation) as nation_lo, max(nation) as nation_hi, count(*) as n, min(avg_price) as vmin, max(avg_price) as vmax from (select pos, month, size, nation, avg_price from ({CUBE_SQL})) group by 1",
    "index_block_touched": f"select pos // {BL} as block_id, count(*) as n_ones from {LONG} where l_extendedprice <= 5000 group by 1",
    "index_block_skipped": f"select block_id from (select distinct pos // {BL} as block_id from {LONG}) where block_id not in (select pos // {BL} from {LONG} where l_extendedprice <= 5000)",
    "index_selectivity": "select count(*) filter (value <= 25) as hits, count(*) as cells, round(count(*) filter (value <= 25) / count(*), 9) as fraction from events",
}

_BOX = And((Dim("month", 12, 23), Dim("size", 10, 14), Value("avg_price", lo=60_000.0)))


def index_block_prune(spark: SparkSession, sf: str) -> DataFrame:
    """Blocks that the catalog's bounds leave for a box and a value range."""
    return prune_blocks(build.block_catalog(opened(spark, sf, "cube").grid, "avg_price"), _BOX, "avg_price")


def index_super_blocks(spark: SparkSession, sf: str) -> DataFrame:
    return super_blocks(build.block_catalog(opened(spark, sf, "cube").grid, "avg_price"), 8)


QUERIES |= {"index_block_prune": index_block_prune, "index_super_blocks": index_super_blocks}
_CAT = f"(select pos // {BL} as block_id, min(month) as month_lo, max(month) as month_hi, min(size) as size_lo, max(size) as size_hi, min(nation) as nation_lo, max(nation) as nation_hi, count(*) as n, min(avg_price) as vmin, max(avg_price) as vmax from ({CUBE_SQL}) group by 1)"
ORACLES |= {
    "index_block_prune": f"select block_id from {_CAT} where month_hi >= 12 and month_lo <= 23 and size_hi >= 10 and size_lo <= 14 and vmax >= 60000",
    "index_super_blocks": f"select block_id // 8 as super_id, min(month_lo) as month_lo, max(month_hi) as month_hi, min(size_lo) as size_lo, max(size_hi) as size_hi, min(nation_lo) as nation_lo, max(nation_hi) as nation_hi, min(vmin) as vmin, max(vmax) as vmax, sum(n)::bigint as n, count(*) as blocks from {_CAT} group by 1",
}

# Access routes: the same rows eight ways.

_P = Value("l_extendedprice", 20_000, 50_000)


def _route(how):
    def q(spark: SparkSession, sf: str) -> DataFrame:
        st = opened(spark, sf, "rows_mid")
        rb = evaluate(st, _P)
        return how(st, rb).select("pos", "l_extendedprice")

    return q


_SEGS = lambda st, rb: access.segments(st, access.segments_of(st, rb))
ROUTES = {
    "access_points": access.points, "access_segments": _SEGS, "access_segments_gap": lambda st, rb: access.segments_gap(st, rb, 5),
    "access_filter_blocks": access.filter_blocks, "access_filter_all": access.filter_all, "access_rarer_bit": access.rarer_bit,
    "access_scan_filter": lambda st, rb: access.scan_filter(st, "l_extendedprice between 20000 and 50000"),
    "access_hybrid": lambda st, rb: access.hybrid(st, rb)[1], "access_hybrid_blocks": access.hybrid_blocks,
}
QUERIES |= {k: _route(v) for k, v in ROUTES.items()}
ORACLES |= {k: f"select pos, l_extendedprice from {MID} where l_extendedprice between 20000 and 50000" for k in ROUTES}


def access_segments_pushed(spark: SparkSession, sf: str) -> DataFrame:
    """Few segments: their ranges go to the files as pushed filters."""
    st = opened(spark, sf, "rows_long")
    rb = evaluate(st, And((Value("l_quantity", 10, 10), Value("l_extendedprice", hi=12_000.0))))
    return _SEGS(st, rb).select("pos", "l_quantity", "l_extendedprice")


def access_batched_segments(spark: SparkSession, sf: str) -> DataFrame:
    st = opened(spark, sf, "rows_mid")
    b = access.batched_segments(access.islands(codec.positions(evaluate(st, _P), BL)), 4)
    return b.groupBy("block_id").agg(F.count("*").alias("calls"), F.sum(F.size("slabs")).cast("long").alias("segments"))


QUERIES |= {"access_segments_pushed": access_segments_pushed, "access_batched_segments": access_batched_segments}
_ISLE = f"select pos // {BL} as block_id, pos - row_number() over (partition by pos // {BL} order by pos) as g, pos from {MID} where l_extendedprice between 20000 and 50000"
ORACLES |= {
    "access_segments_pushed": f"select pos, l_quantity, l_extendedprice from {LONG} where l_quantity = 10 and l_extendedprice <= 12000",
    "access_batched_segments": f"select block_id, ceil(count(*) / 4)::bigint as calls, count(*) as segments from (select block_id, g from ({_ISLE}) group by 1, 2) group by 1",
}
