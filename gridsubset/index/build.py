"""Building a block index: one native bitmap per (variable, level, bin, block), higher levels from lower ones, and the block catalog."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.index.binning import Bins
from gridsubset.model.grid import Grid, bit

FANOUT = 8


def low_level(grid: Grid, var: str, bins: Bins) -> DataFrame:
    """variable, level 0, bin_id, block_id, n_ones, bm. Blocks do not meet, so sorted cells are not shuffled beyond partial bitmaps."""
    cells = grid.cells.select("block_id", bins.of(F.col(var)).alias("bin_id"), bit(grid.block_len).alias("bit"))
    made = cells.groupBy("block_id", "bin_id").agg(F.bitmap_construct_agg("bit").alias("bm"))
    return made.select(F.lit(var).alias("variable"), F.lit(0).alias("level"), "bin_id", "block_id", F.bitmap_count("bm").alias("n_ones"), "bm")


def interval_level(low: DataFrame, fanout: int = FANOUT, level: int = 1) -> DataFrame:
    """Disjoint groups of ``fanout`` neighbouring bins; the null bin stays out."""
    up = low.where("bin_id >= 0").groupBy("variable", F.floor(F.col("bin_id") / fanout).cast("int").alias("bin_id"), "block_id").agg(F.bitmap_or_agg("bm").alias("bm"))
    return up.select("variable", F.lit(level).alias("level"), "bin_id", "block_id", F.bitmap_count("bm").alias("n_ones"), "bm")


def range_level(low: DataFrame, bins: Bins, fanout: int = FANOUT, level: int = 2) -> DataFrame:
    """Cumulative vectors: bin k holds all values of the bins below (k + 1) * fanout."""
    last = max((bins.count - 1) // fanout, 0)
    reach = F.explode(F.sequence(F.floor(F.col("bin_id") / fanout).cast("int"), F.lit(last))).alias("upto")
    up = low.where("bin_id >= 0").select("variable", "block_id", "bm", reach).groupBy("variable", "upto", "block_id").agg(F.bitmap_or_agg("bm").alias("bm"))
    return up.select("variable", F.lit(level).alias("level"), F.col("upto").alias("bin_id"), "block_id", F.bitmap_count("bm").alias("n_ones"), "bm")


def build(grid: Grid, bins: dict[str, Bins], fanout: int = FANOUT) -> DataFrame:
    """Both levels of all variables in ``bins``."""
    out = None
    for var, b in bins.items():
        low = low_level(grid, var, b)
        both = low.unionByName(interval_level(low, fanout))
        out = both if out is None else out.unionByName(both)
    return out


def block_catalog(grid: Grid, var: str) -> DataFrame:
    """block_id, least and most id per axis, cells, least and most value."""
    ids = grid.with_ids(grid.cells)
    bounds = [f(a.name).alias(f"{a.name}_{n}") for a in grid.axes for f, n in ((F.min, "lo"), (F.max, "hi"))]
    return ids.groupBy("block_id").agg(*bounds, F.count("*").alias("n"), F.min(var).alias("vmin"), F.max(var).alias("vmax"))


def bounds(grid: Grid) -> DataFrame:
    """block_id, least and most id per axis and value per variable: the catalog of all variables."""
    ids = grid.with_ids(grid.cells)
    per = [f(c).alias(f"{c}_{n}") for c in (*[a.name for a in grid.axes], *grid.variables) for f, n in ((F.min, "lo"), (F.max, "hi"))]
    return ids.groupBy("block_id").agg(*per)


def size_report(index: DataFrame, cells: int, bins: int, value_bytes: int = 8) -> DataFrame:
    """variable, level, vectors, set bits, stored bytes, bits of uncompressed vectors and bytes of the data."""
    agg = index.groupBy("variable", "level").agg(F.count("*").alias("vectors"), F.sum("n_ones").alias("ones"), F.sum(F.length("bm")).alias("stored_bytes"))
    return agg.withColumns({"plain_bits": F.lit(cells * bins).cast("long"), "data_bytes": F.lit(cells * value_bytes).cast("long")})
