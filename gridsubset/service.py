"""Requests end to end: store, describe, retrieve, and the registry of backends.

The control step of a transfer (agreeing on request and source) is separate from the data step, so a data step can be replaced:
``whole`` sends every element of a variable, ``subset`` goes through the index.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import Future, ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset import access, descriptors
from gridsubset.index.evaluate import evaluate
from gridsubset.model.grid import Grid
from gridsubset.query.parser import Malformed, parse_request, parse_select, parse_where
from gridsubset.store import Stored, default_bins
from gridsubset.store import store as write

_backends: dict[str, Callable[[Stored, str], DataFrame]] = {}
_pool = ThreadPoolExecutor(2, thread_name_prefix="store")


def backend(name: str, made: Callable[[Stored, str], DataFrame] | None = None) -> Callable[[Stored, str], DataFrame]:
    """Registers a data step, or gives a registered one."""
    if made:
        _backends[name] = made
    if name not in _backends:
        raise KeyError(f"no backend {name}; there are {sorted(_backends)}")
    return _backends[name]


def subset(st: Stored, where: str) -> DataFrame:
    """Cells of a condition by the cheaper way per block."""
    if not where:
        return st.cells
    return access.hybrid_blocks(st, evaluate(st, parse_where(where, st.grid))).drop("choice")


backend("subset", subset)
backend("whole", lambda st, where: st.cells)


def sql(st: Stored, text: str, how: str = "subset") -> DataFrame:
    """SELECT columns FROM grid WHERE condition, by a backend."""
    s = parse_select(st.spark, text)
    if s.source.lower() != st.grid.name:
        raise Malformed(f"{s.source} is not {st.grid.name}")
    out = st.grid.with_ids(backend(how)(st, s.where))
    return out if s.columns == ("*",) else out.select(*s.columns)


def register_view(st: Stored, name: str | None = None) -> str:
    """A virtual relation over a stored grid: axis ids, coordinates and variables, for plain Spark SQL."""
    df = st.grid.with_ids(st.cells)
    for coord, (axis, values) in st.grid.coords.items():
        df = df.join(values.select(F.col("id").cast("int").alias(axis), F.col("coord").alias(coord)), axis, "left")
    df.createOrReplaceTempView(name or st.grid.name)
    return name or st.grid.name


def describe(st: Stored) -> DataFrame:
    """The answer to a describe request: all parts of the description as JSON."""
    return descriptors.describe(st)


def retrieve(uri: str, find: Callable[[str], Stored]) -> DataFrame:
    """The rows of a retrieve request; ``find`` gives the stored grid of a path."""
    r = parse_request(uri)
    if r.kind != "retrieve":
        raise Malformed(f"{r.kind} is no retrieve request")
    return sql(find(r.path), r.sql)


def store(grid: Grid, path: str, wait: bool = True) -> Stored | Future:
    """Builds index and copies in the background unless waited for; readers of the source are not disturbed."""

    def work() -> Stored:
        grid.cells.sparkSession.sparkContext.setLocalProperty("spark.scheduler.pool", "store")
        return write(grid, default_bins(grid), path)

    return work() if wait else _pool.submit(work)


def session(control: Callable[[str], str], data: str) -> Callable[[Stored, str], DataFrame]:
    """A transfer whose control step stays as it is while the data step is the named backend."""

    def go(st: Stored, text: str) -> DataFrame:
        return sql(st, control(text), data)

    return go


def pipeline(access_: Callable[[], DataFrame], process: Callable[[DataFrame], DataFrame], channel: Callable[[DataFrame], object]) -> object:
    """Access, processing and channel in turn; the first two stay lazy."""
    return channel(process(access_()))
