"""Grids over the given tables, with the SQL that gives the same cells to an oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.model.address import ranked
from gridsubset.model.grid import BLOCK, Axis, Grid, addressed
from gridsubset.tables import table

#: Total orders of the line items: values in long, middling and short runs.
KEYS = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
ORDERS = {
    "rows_long": ["l_quantity", "l_extendedprice", *KEYS],
    "rows_mid": ["l_quantity", "l_linenumber", "l_extendedprice", "l_orderkey", "l_partkey", "l_suppkey"],
    "rows_short": [*KEYS, "l_extendedprice"],
}
ROW_VARIABLES = ("l_extendedprice", "l_quantity", "l_discount", "l_tax")


def _count(df: DataFrame) -> int:
    return df.count()


def series(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    e = table(spark, sf_dir, "events")
    cells = addressed(e.select(F.col("event_id").alias("pos"), F.col("value").cast("double").alias("value")), block_len)
    ts = e.select(F.col("event_id").alias("id"), F.col("ts").alias("coord"))
    kind = e.select(F.col("event_id").alias("id"), F.col("event_type").alias("coord"))
    return Grid("series", cells, (Axis("event", _count(e)),), ("value",), {"ts": ("event", ts), "event_type": ("event", kind)}, block_len)


def matrix(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    v = table(spark, sf_dir, "embeddings")
    cells = v.select("vec_id", F.posexplode("embedding").alias("i", "x")).select((F.col("vec_id") * 64 + F.col("i")).alias("pos"), F.col("x").cast("double").alias("embedding"))
    label = v.select(F.col("vec_id").alias("id"), F.col("label").alias("coord"))
    return Grid("matrix", addressed(cells, block_len), (Axis("vec", _count(v)), Axis("component", 64)), ("embedding",), {"label": ("vec", label)}, block_len)


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    li, s, p = (table(spark, sf_dir, t) for t in ("lineitem", "supplier", "part"))
    s, p = s.select("s_suppkey", "s_nationkey"), p.select("p_partkey", "p_size")
    return li.join(s, li.l_suppkey == s.s_suppkey).join(p, li.l_partkey == p.p_partkey)


def cube(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    """Ship month by part size by supplier nation, empty cells null."""
    rows = _lines(spark, sf_dir)
    first, last = table(spark, sf_dir, "lineitem").agg(F.min(F.year("l_shipdate")), F.max((F.year("l_shipdate") * 12 + F.month("l_shipdate")).cast("long"))).first()
    months, nations = int(last - first * 12), 25
    month = (F.year("l_shipdate") - F.lit(first)) * 12 + F.month("l_shipdate") - 1
    pos = (month.cast("long") * 50 + F.col("p_size") - 1) * nations + F.col("s_nationkey")
    price, qty = F.sum(F.col("l_extendedprice").cast("decimal(18,2)")), F.sum(F.col("l_quantity").cast("decimal(18,2)"))
    full = rows.groupBy(pos.alias("pos")).agg(price.alias("p"), qty.alias("q"), F.count("*").alias("n"))
    mean = F.expr("cast(p * 10000 as bigint) div n") / F.lit(10000.0)  # four places by whole numbers, so that every engine agrees
    full = full.select("pos", mean.alias("avg_price"), F.col("q").cast("double").alias("sum_qty"), F.col("n").cast("double").alias("n"))
    every = spark.range(months * 50 * nations).withColumnRenamed("id", "pos")
    cells = every.join(full, "pos", "left")
    start = spark.range(months).select("id", F.expr(f"make_timestamp_ntz({first} + id div 12, 1 + id % 12, 1, 0, 0, 0)").alias("coord"))
    size = spark.range(50).select("id", (F.col("id") + 1).cast("int").alias("coord"))
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    name = nation.select(F.col("n_nationkey").cast("long").alias("id"), F.col("n_name").alias("coord"))
    region = nation.join(region, nation.n_regionkey == region.r_regionkey).select(F.col("n_nationkey").cast("long").alias("id"), F.col("r_name").alias("coord"))
    coords = {"month_start": ("month", start), "part_size": ("size", size), "nation_name": ("nation", name), "region_name": ("nation", region)}
    return Grid("cube", addressed(cells, block_len), (Axis("month", months), Axis("size", 50), Axis("nation", nations)), ("avg_price", "sum_qty", "n"), coords, block_len)


def orders(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    o = table(spark, sf_dir, "orders")
    cells = o.select(F.col("o_orderkey").alias("pos"), F.col("o_totalprice").cast("double").alias("o_totalprice"))
    date = o.select(F.col("o_orderkey").alias("id"), F.col("o_orderdate").alias("coord"))
    priority = o.select(F.col("o_orderkey").alias("id"), F.col("o_orderpriority").alias("coord"))
    return Grid("orders", addressed(cells, block_len), (Axis("order", _count(o)),), ("o_totalprice",), {"o_orderdate": ("order", date), "o_orderpriority": ("order", priority)}, block_len)


def rows(spark: SparkSession, sf_dir: str, order: str, block_len: int = BLOCK) -> Grid:
    li = table(spark, sf_dir, "lineitem")
    at = ranked(li.select(*KEYS, "l_shipdate", *[F.col(v).cast("double").alias(v) for v in ROW_VARIABLES]), ORDERS[order])
    cells = addressed(at.select("pos", *ROW_VARIABLES), block_len)
    ship = at.select(F.col("pos").alias("id"), F.col("l_shipdate").alias("coord"))
    return Grid(order, cells, (Axis("row", _count(li)),), ROW_VARIABLES, {"l_shipdate": ("row", ship)}, block_len)


def conversations(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    """Ragged groups of turns, missing turns null."""
    c = table(spark, sf_dir, "conversations")
    n = c.agg(F.max("conv_id")).first()[0] + 1
    turns = c.groupBy((F.col("conv_id") * 8 + F.col("turn")).alias("pos")).agg(F.max(F.length("text")).cast("double").alias("chars"))
    cells = spark.range(n * 8).withColumnRenamed("id", "pos").join(turns, "pos", "left")
    return Grid("conversations", addressed(cells, block_len), (Axis("conv", n), Axis("turn", 8)), ("chars",), {}, block_len)


def docs(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    d, lab = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    j = d.join(lab, "doc_id", "left")
    cells = addressed(j.select(F.col("doc_id").alias("pos"), *[F.col(c).cast("double").alias(c) for c in ("n_chars", "quality", "toxic")]), block_len)
    coord = lambda c: ("doc", d.select(F.col("doc_id").alias("id"), F.col(c).alias("coord")))
    return Grid("docs", cells, (Axis("doc", _count(d)),), ("n_chars", "quality", "toxic"), {"lang": coord("lang"), "source": coord("source")}, block_len)


def pages(spark: SparkSession, sf_dir: str, block_len: int = BLOCK) -> Grid:
    p = table(spark, sf_dir, "pages")
    cells = addressed(p.select(F.col("page_id").alias("pos"), F.length("html").cast("double").alias("chars")), block_len)
    host = p.select(F.col("page_id").alias("id"), F.parse_url("url", F.lit("HOST")).alias("coord"))
    return Grid("pages", cells, (Axis("page", _count(p)),), ("chars",), {"host": ("page", host)}, block_len)


BUILDERS = {
    "series": series, "matrix": matrix, "cube": cube, "orders": orders, "conversations": conversations, "docs": docs, "pages": pages,
    **{name: (lambda s, d, block_len=BLOCK, name=name: rows(s, d, name, block_len)) for name in ORDERS},
}


def rows_sql(order: str) -> str:
    return f"select row_number() over (order by {', '.join(ORDERS[order])}) - 1 as pos, l_extendedprice, l_quantity, l_discount, l_tax, l_shipdate from lineitem"


CUBE_SQL = """
select e.pos, (e.pos // 1250)::int as month, ((e.pos // 25) % 50)::int as size, (e.pos % 25)::int as nation, avg_price, sum_qty, n, y0 from
(select unnest(range(((max(year(l_shipdate) * 12 + month(l_shipdate)) - min(year(l_shipdate)) * 12) * 1250)::bigint)) as pos, min(year(l_shipdate)) as y0 from lineitem) e
left join (
  select (((year(l_shipdate) - (select min(year(l_shipdate)) from lineitem)) * 12 + month(l_shipdate) - 1) * 50 + p_size - 1) * 25 + s_nationkey as pos,
    ((sum(l_extendedprice::decimal(18,2)) * 10000)::bigint // count(*)) / 10000.0::double as avg_price, sum(l_quantity::decimal(18,2))::double as sum_qty, count(*)::double as n
  from lineitem join supplier on l_suppkey = s_suppkey join part on l_partkey = p_partkey group by 1) f on e.pos = f.pos
"""
