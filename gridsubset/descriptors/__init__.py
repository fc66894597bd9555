"""Descriptions of a dataset in three parts: where it lies, how it is laid out, and how its values are distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.model.grid import Grid

#: Names of one format's terms in the other's.
TERMS = {"netcdf": {"dataset": "variable", "data_space": "dimension", "dimension_scale": "coordinate_variable"}, "hdf5": {"variable": "dataset", "dimension": "data_space", "coordinate_variable": "dimension_scale"}}


def rename(df: DataFrame, fmt: str) -> DataFrame:
    """Columns in the vocabulary of a format."""
    return df.withColumnsRenamed(TERMS[fmt])


def physical(df: DataFrame) -> DataFrame:
    """path, bytes and rows of the files behind a DataFrame."""
    m = df.select("_metadata.file_path", "_metadata.file_size")
    return m.groupBy(F.col("file_path").alias("path")).agg(F.max("file_size").alias("bytes"), F.count("*").alias("rows"))


def layout(grid: Grid) -> DataFrame:
    """variable, type, axis number, name and length, and the coordinates that lie on the axis with their number of values."""
    spark = grid.cells.sparkSession
    kinds = dict(grid.cells.dtypes)
    rows = [(v, kinds[v], i, a.name, a.length, sorted(c for c, (on, _) in grid.coords.items() if on == a.name)) for v in grid.variables for i, a in enumerate(grid.axes)]
    return spark.createDataFrame(rows, "variable string, dtype string, axis int, axis_name string, length long, coordinates array<string>")


def distribution(index: DataFrame, var: str, level: int = 0) -> DataFrame:
    """bin_id and elements of every bin, from the index's counts alone; no value is read."""
    own = index.where((F.col("variable") == var) & (F.col("level") == level))
    return own.groupBy("bin_id").agg(F.sum("n_ones").cast("long").alias("n"))


def distribution_scan(grid: Grid, var: str, bins) -> DataFrame:
    """The same by a scan."""
    return grid.cells.groupBy(bins.of(F.col(var)).alias("bin_id")).agg(F.count("*").alias("n"))


def flatten_groups(df: DataFrame, levels: list[str], leaf: str) -> DataFrame:
    """path and members of a group tree whose levels are columns."""
    return df.groupBy(F.concat(F.lit("/"), F.concat_ws("/", *levels)).alias("path")).agg(F.count(leaf).alias("members"))


def as_json(df: DataFrame, part: str) -> DataFrame:
    """A description part as JSON lines, for sending."""
    return df.select(F.lit(part).alias("part"), F.to_json(F.struct(*df.columns)).alias("said"))


def describe(st) -> DataFrame:
    """All three parts of a stored grid."""
    out = as_json(physical(st.spark.read.parquet(f"{st.path}/cells")), "physical").unionByName(as_json(layout(st.grid), "layout"))
    for v in st.grid.variables:
        out = out.unionByName(as_json(distribution(st.index, v).withColumn("variable", F.lit(v)), "distribution"))
    return out
