"""NetCDF classic files (CDF-1 and CDF-2) by their public layout: header to schema, slabs to Arrow batches, and a writer.

Only fixed-size variables are handled; the record dimension is written as a fixed one. Values are big-endian on disk.
"""

from __future__ import annotations

import io
import struct
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Tags and types of the format.
DIMENSION, VARIABLE, ATTRIBUTE = 10, 11, 12
TYPES = {1: ">i1", 2: "S1", 3: ">i2", 4: ">i4", 5: ">f4", 6: ">f8"}
CODES = {"i1": 1, "S1": 2, "i2": 3, "i4": 4, "f4": 5, "f8": 6}
SPARK = {">i1": T.ByteType(), ">i2": T.ShortType(), ">i4": T.IntegerType(), ">f4": T.FloatType(), ">f8": T.DoubleType()}


class BadFile(ValueError):
    """Not a readable file of this format."""


@dataclass(frozen=True)
class Variable:
    name: str
    dims: tuple[int, ...]
    kind: str
    size: int
    begin: int


@dataclass(frozen=True)
class Header:
    dims: tuple[tuple[str, int], ...]
    variables: tuple[Variable, ...]
    attributes: dict

    def variable(self, name: str) -> Variable:
        for v in self.variables:
            if v.name == name:
                return v
        raise KeyError(f"no variable {name}")

    def shape(self, v: Variable) -> tuple[int, ...]:
        return tuple(self.dims[d][1] for d in v.dims)


class _Read:
    def __init__(self, f):
        self.f = f

    def take(self, n: int) -> bytes:
        b = self.f.read(n)
        if len(b) < n:
            raise BadFile("the file ends inside its header")
        return b

    def int(self) -> int:
        return struct.unpack(">i", self.take(4))[0]

    def long(self) -> int:
        return struct.unpack(">q", self.take(8))[0]

    def name(self) -> str:
        n = self.int()
        return self.take(n + (-n % 4))[:n].decode()

    def attributes(self) -> dict:
        tag, n = self.int(), self.int()
        if tag not in (0, ATTRIBUTE):
            raise BadFile("attributes expected")
        out = {}
        for _ in range(n):
            name, kind, many = self.name(), self.int(), self.int()
            width = np.dtype(TYPES[kind]).itemsize * many
            raw = self.take(width + (-width % 4))[:width]
            out[name] = raw.decode() if kind == 2 else np.frombuffer(raw, TYPES[kind]).tolist()
        return out


def header(f) -> Header:
    """Reads only the header."""
    r = _Read(f)
    magic = r.take(4)
    if magic[:3] != b"CDF" or magic[3] not in (1, 2):
        raise BadFile("not a classic file")
    records = r.int()
    tag, n = r.int(), r.int()
    if tag not in (0, DIMENSION):
        raise BadFile("dimensions expected")
    dims = []
    for _ in range(n):
        name, length = r.name(), r.int()
        dims.append((name, length or max(records, 0)))
    attributes = r.attributes()
    tag, n = r.int(), r.int()
    if tag not in (0, VARIABLE):
        raise BadFile("variables expected")
    found = []
    for _ in range(n):
        name = r.name()
        ids = tuple(r.int() for _ in range(r.int()))
        r.attributes()
        kind, size = TYPES[r.int()], r.int()
        found.append(Variable(name, ids, kind, size, r.int() if magic[3] == 1 else r.long()))
    return Header(tuple(dims), tuple(found), attributes)


def _name(s: str) -> bytes:
    b = s.encode()
    return struct.pack(">i", len(b)) + b + b"\0" * (-len(b) % 4)


def write(path: str, dims: list[tuple[str, int]], variables: dict[str, tuple[list[str], np.ndarray]]) -> None:
    """Writes a CDF-2 file of fixed-size variables: name -> (dimension names, array)."""
    order = [d for d, _ in dims]
    arrays = {n: np.ascontiguousarray(a, dtype=a.dtype.newbyteorder(">")) for n, (_, a) in variables.items()}

    def head(begins: dict[str, int]) -> bytes:
        out = io.BytesIO()
        out.write(b"CDF\x02" + struct.pack(">iii", 0, DIMENSION if dims else 0, len(dims)))
        for n, length in dims:
            out.write(_name(n) + struct.pack(">i", length))
        out.write(struct.pack(">ii", 0, 0) + struct.pack(">ii", VARIABLE if variables else 0, len(variables)))
        for n, (on, _) in variables.items():
            a = arrays[n]
            out.write(_name(n) + struct.pack(">i", len(on)) + b"".join(struct.pack(">i", order.index(d)) for d in on) + struct.pack(">ii", 0, 0))
            out.write(struct.pack(">iiq", CODES[a.dtype.str[1:]], a.nbytes + (-a.nbytes % 4), begins[n]))
        return out.getvalue()

    at, begins = len(head(dict.fromkeys(variables, 0))), {}
    for n, a in arrays.items():
        begins[n] = at
        at += a.nbytes + (-a.nbytes % 4)
    with open(path, "wb") as f:
        f.write(head(begins))
        for a in arrays.values():
            f.write(a.tobytes() + b"\0" * (-a.nbytes % 4))


class Slab(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.var, self.step = options["path"], options["variable"], int(options.get("slab", 1 << 20))

    def partitions(self) -> list[Slab]:
        with open(self.path, "rb") as f:
            h = header(f)
        n = int(np.prod(h.shape(h.variable(self.var)), dtype=np.int64))
        return [Slab(a, min(a + self.step, n)) for a in range(0, n, self.step)]

    def read(self, part: Slab) -> Iterator[pa.RecordBatch]:
        with open(self.path, "rb") as f:
            h = header(f)
            v = h.variable(self.var)
            width = np.dtype(v.kind).itemsize
            f.seek(v.begin + part.lo * width)
            raw = f.read((part.hi - part.lo) * width)
        if len(raw) < (part.hi - part.lo) * width:
            raise BadFile("the file ends inside a variable")
        values = np.frombuffer(raw, v.kind).astype(np.dtype(v.kind).newbyteorder("="))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(part.lo, part.hi)), pa.array(values)], ["pos", self.var])


class NetcdfClassic(DataSource):
    """``spark.read.format("netcdf_classic").option("path", ...).option("variable", ...)``: pos and the variable; the path must be readable by every executor."""

    @classmethod
    def name(cls) -> str:
        return "netcdf_classic"

    def schema(self) -> T.StructType:
        with open(self.options["path"], "rb") as f:
            h = header(f)
        v = h.variable(self.options["variable"])
        return T.StructType([T.StructField("pos", T.LongType(), False), T.StructField(v.name, SPARK[v.kind], False)])

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return _Reader(dict(self.options))
