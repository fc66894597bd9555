"""A source over a stored grid's cells: comparisons on pos and block_id that Spark hands over choose the row groups that are read."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as pads
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, path: str, schema: T.StructType):
        self.path, self.names = path.removeprefix("file://").removeprefix("file:"), [f.name for f in schema.fields]
        self.kept: list[tuple[str, str, object]] = []

    def pushFilters(self, filters):  # noqa: N802 - Spark's name
        signs = {EqualTo: "=", GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<="}
        for f in filters:
            if type(f) in signs and len(f.attribute) == 1 and f.attribute[0] in ("pos", "block_id"):
                self.kept.append((f.attribute[0], signs[type(f)], f.value))
            else:
                yield f

    def partitions(self) -> list[File]:
        return [File(p) for p in pads.dataset(self.path, partitioning="hive").files]

    def read(self, part: File) -> Iterator[pa.RecordBatch]:
        cond = None
        for name, sign, value in self.kept:
            field = pads.field(name)
            c = {"=": field == value, ">": field > value, ">=": field >= value, "<": field < value, "<=": field <= value}[sign]
            cond = c if cond is None else cond & c
        for b in pads.dataset(part.path).to_batches(columns=self.names, filter=cond):
            if b.num_rows:
                yield b


class GridSubset(DataSource):
    """``spark.read.format("gridsubset").option("path", <cells folder>)``."""

    @classmethod
    def name(cls) -> str:
        return "gridsubset"

    def schema(self) -> T.StructType:
        kinds = {"int64": T.LongType(), "double": T.DoubleType(), "int32": T.IntegerType(), "string": T.StringType()}
        found = pads.dataset(self.options["path"].removeprefix("file://").removeprefix("file:"), partitioning="hive").schema
        return T.StructType([T.StructField(f.name, kinds[str(f.type)]) for f in found if f.name != "part"])

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return _Reader(self.options["path"], schema)
