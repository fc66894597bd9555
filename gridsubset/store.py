"""Stored grids: cells in position order by super-blocks, the same as one array row per block for reads at positions, a block index and the
bounds of every block beside them, and a session-wide shelf."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.index import binning
from gridsubset.index.binning import Bins
from gridsubset.index.build import bounds, build
from gridsubset.model.grid import Grid
from gridsubset.model.testgrids import BUILDERS
from gridsubset.tables import checkpoint_dir

SUPER = 1024


@dataclass(frozen=True)
class Stored:
    spark: SparkSession
    grid: Grid
    bins: dict[str, Bins]
    cells: DataFrame
    index: DataFrame
    path: str
    #: block_id, cells: all cells of a block in position order, so that offsets are positions; None where the grid has gaps.
    slabs: DataFrame | None = None
    #: block_id and the least and most axis ids and values of a block.
    bounds: DataFrame | None = None

    def slabs_near(self, lo: int, hi: int) -> DataFrame:
        return self.slabs.where(F.col("block_id").between(lo, hi))

    def near(self, lo: int, hi: int) -> DataFrame:
        """Cells of the blocks lo..hi: whole super-block directories are left out, and row groups by their block bounds."""
        cells = self.spark.read.parquet(f"{self.path}/cells")
        return cells.where(F.col("part").between(lo // SUPER, hi // SUPER) & F.col("block_id").between(lo, hi)).drop("part")


def store(grid: Grid, bins: dict[str, Bins], path: str) -> Stored:
    """Writes cells (by super-block directory, sorted by position) and index; the source stays as it is."""
    spark = grid.cells.sparkSession
    parts = max(1, -(-grid.blocks // 64))
    cells = grid.cells.withColumn("part", F.floor(F.col("block_id") / SUPER).cast("int"))
    cells.repartitionByRange(parts, "pos").sortWithinPartitions("pos").write.mode("overwrite").partitionBy("part").parquet(f"{path}/cells")
    held = spark.read.parquet(f"{path}/cells").drop("part")
    # An index file holds a range of blocks, so tasks that combine vectors share no block.
    made = build(Grid(grid.name, held, grid.axes, grid.variables, grid.coords, grid.block_len), bins)
    made = made.withColumn("bm", F.substring("bm", 1, -(-grid.block_len // 8)))  # a native vector is as long as the longest block's
    made.repartitionByRange(max(8, parts), "block_id").sortWithinPartitions("variable", "level", "bin_id", "block_id").write.mode("overwrite").partitionBy("variable", "level").parquet(f"{path}/index")
    index = spark.read.parquet(f"{path}/index")
    own = Grid(grid.name, held, grid.axes, grid.variables, grid.coords, grid.block_len)
    bounds(own).repartitionByRange(max(1, parts // 64), "block_id").write.mode("overwrite").parquet(f"{path}/bounds")
    slabs = None
    if held.count() == grid.size:
        cells = F.sort_array(F.collect_list(F.struct("pos", *grid.variables))).alias("cells")  # at most a block's cells
        held.groupBy("block_id").agg(cells).repartitionByRange(parts, "block_id").sortWithinPartitions("block_id").write.mode("overwrite").parquet(f"{path}/slabs")
        slabs = spark.read.parquet(f"{path}/slabs")
    return Stored(spark, own, bins, held, index, path, slabs, spark.read.parquet(f"{path}/bounds"))


def default_bins(grid: Grid) -> dict[str, Bins]:
    """One bin per value for variables of few values, equal depth for the others."""
    out = {}
    for v in grid.variables:
        few = grid.cells.where(F.col(v).isNotNull()).select(v).distinct().limit(65).count()
        out[v] = binning.distinct(grid.cells, v) if few <= 64 else binning.equal_depth(grid.cells, v, 32)
    return out


_shelf: dict[tuple[str, str, str, int], Stored] = {}


def opened(spark: SparkSession, sf_dir: str, name: str, block_len: int = 4096) -> Stored:
    """The stored grid ``name`` over the tables at ``sf_dir``; stored on first use in an application."""
    key = (spark.sparkContext.applicationId, sf_dir, name, block_len)
    if key not in _shelf:
        grid = BUILDERS[name](spark, sf_dir, block_len)
        _shelf[key] = store(grid, default_bins(grid), f"{checkpoint_dir(spark)}/grids/{name}-{uuid.uuid4().hex}")
    return _shelf[key]
