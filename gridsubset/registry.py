"""All queries of the subsetting engine with their SQL twins, gathered from the modules that hold them."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

MODULES: tuple[str, ...] = ("bench.subset_queries", "bench.model_queries", "bench.more_queries", "bench.timed", "ops.queries")

Query = Callable[[SparkSession, str], DataFrame]


def _gather(what: str) -> dict:
    out: dict = {}
    for name in MODULES:
        found = getattr(importlib.import_module(f"gridsubset.{name}"), what)
        if twice := out.keys() & found.keys():
            raise ValueError(f"registered twice: {sorted(twice)}")
        out |= found
    return out


def queries() -> dict[str, Query]:
    return _gather("QUERIES")


def oracle_sql() -> dict[str, str]:
    return _gather("ORACLES")
