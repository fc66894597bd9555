"""Bits of axis predicates, made when asked for and never stored, and the mapping of coordinates to axis ids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.model.grid import Grid

MOST_RANGES = 128


def any_of(conditions: list[Column]) -> Column:
    """Disjunction as a balanced tree, so that hundreds of terms stay shallow."""
    if len(conditions) == 1:
        return conditions[0]
    mid = len(conditions) // 2
    return any_of(conditions[:mid]) | any_of(conditions[mid:])


def _within(id_: Column, ranges: list[tuple[int, int]]) -> Column:
    return any_of([(id_ >= lo) & (id_ <= hi) for lo, hi in ranges])


def block_span(grid: Grid, axis: str, lo: int, hi: int) -> tuple[int, int]:
    """The blocks that can hold ids lo..hi: a range for the outermost axis, all blocks for inner ones."""
    i = grid.axis(axis)
    if i:
        return 0, grid.blocks - 1
    s = grid.stride(0)
    return max(lo * s // grid.block_len, 0), min(((hi + 1) * s - 1) // grid.block_len, grid.blocks - 1)


def touched(spark: SparkSession, grid: Grid, spans: list[tuple[int, int]]) -> DataFrame:
    """block_id of the blocks in all spans."""
    lo, hi = max(a for a, _ in spans), min(z for _, z in spans)
    return spark.range(lo, max(hi + 1, lo)).select(F.col("id").alias("block_id"))


def dim_bits(spark: SparkSession, grid: Grid, axis: str, ranges: list[tuple[int, int]], span: tuple[int, int] | None = None) -> DataFrame:
    """block_id, bm of the positions whose id lies in a range; ids are computed, no cell is read."""
    if not ranges:
        return spark.range(0).select(F.col("id").alias("block_id"), F.lit(b"").alias("bm"))
    own = block_span(grid, axis, min(a for a, _ in ranges), max(z for _, z in ranges))
    blocks = touched(spark, grid, [own, span] if span else [own])
    cells = blocks.select("block_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(grid.block_len - 1).cast("long"))).alias("bit"))
    cells = cells.withColumn("pos", F.col("block_id") * grid.block_len + F.col("bit")).where(F.col("pos") < grid.size)
    return cells.where(_within(grid.axis_id(axis, F.col("pos")), ranges)).groupBy("block_id").agg(F.bitmap_construct_agg("bit").alias("bm"))


def coord_ids(grid: Grid, coord: str, condition: str) -> DataFrame:
    """axis ids (id) whose coordinate fulfils the condition."""
    return grid.coords[coord][1].where(F.expr(condition)).select("id")


def id_ranges(ids: DataFrame, group: int = 1 << 20) -> DataFrame:
    """lo, hi of runs of ids; runs are found inside groups of ids, so a run over a group's border comes in two parts."""
    g = ids.withColumn("g", F.floor(F.col("id") / group))
    g = g.withColumn("run", F.col("id") - F.row_number().over(W.partitionBy("g").orderBy("id")))
    return g.groupBy("g", "run").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).select("lo", "hi")


def coord_bits(spark: SparkSession, grid: Grid, coord: str, condition: str) -> DataFrame:
    """block_id, bm of the positions whose coordinate fulfils the condition."""
    axis = grid.coords[coord][0]
    ids = coord_ids(grid, coord, condition)
    i = grid.axis(axis)
    if grid.stride(i) == 1 and i == 0:  # one axis: ids are positions, however many ranges they form
        return ids.groupBy(F.floor(F.col("id") / grid.block_len).cast("long").alias("block_id")).agg(F.bitmap_construct_agg(F.pmod("id", F.lit(grid.block_len))).alias("bm"))
    few = id_ranges(ids).orderBy("lo").limit(MOST_RANGES + 1).collect()
    if len(few) <= MOST_RANGES:
        return dim_bits(spark, grid, axis, [(r[0], r[1]) for r in few])
    blocks = touched(spark, grid, [(0, grid.blocks - 1)])
    cells = blocks.select("block_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(grid.block_len - 1).cast("long"))).alias("bit"))
    cells = cells.withColumn("id", grid.axis_id(axis, F.col("block_id") * grid.block_len + F.col("bit")).cast("long"))
    return cells.join(ids, "id", "left_semi").groupBy("block_id").agg(F.bitmap_construct_agg("bit").alias("bm"))
