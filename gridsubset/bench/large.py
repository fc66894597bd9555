"""Measured runs on a generated grid that is large enough for work to outweigh the start of jobs: smooth values with a little noise, so that hits come in runs."""

from __future__ import annotations

import math
import time
import uuid

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from gridsubset import access, transfer
from gridsubset.bench.timed import ROUTES, emptied, index_seconds, seconds
from gridsubset.index.binning import explicit
from gridsubset.index.build import low_level
from gridsubset.index.evaluate import evaluate
from gridsubset.model.grid import MOST_BLOCK, Axis, Grid, addressed
from gridsubset.query.ast import Value
from gridsubset.store import Stored, store
from gridsubset.tables import checkpoint_dir

PERIOD = 300_000


def grid(spark: SparkSession, cells: int) -> Grid:
    """Values between about 0 and 100: a wave over positions, and noise of a hundredth of its height."""
    p = F.col("id")
    wave = 50 + 49 * F.sin(p * F.lit(2 * math.pi / PERIOD)) + F.pmod(F.xxhash64("id"), F.lit(1000)) / 1000.0
    rows = spark.range(cells).select(p.alias("pos"), wave.alias("value"))
    return Grid("large", addressed(rows, MOST_BLOCK), (Axis("cell", cells),), ("value",), {}, MOST_BLOCK)


def stored(spark: SparkSession, cells: int) -> Stored:
    g = grid(spark, cells)
    return store(g, {"value": explicit([i * 100 / 32 for i in range(33)])}, f"{checkpoint_dir(spark)}/grids/large-{uuid.uuid4().hex}")


def fitted(st: Stored, tops: tuple[float, ...] = (1.0, 8.0, 30.0, 70.0, 95.0)) -> dict[str, float]:
    """Unit times of this machine from reads of training ranges: segments by hits and filtering by blocks, each as a line."""
    x: dict[str, list[tuple[float, float]]] = {"segments": [], "filter": []}
    for top in tops:
        rb = access.held(evaluate(st, Value("value", hi=top)))
        e = access.extent(rb)
        for name, by in (("segments", e.hits), ("filter", e.blocks)):
            x[name].append((by, min(seconds(lambda name=name, rb=rb: emptied(ROUTES[name](st, rb))) for _ in range(2))))
    line = {name: np.polyfit(*zip(*pairs, strict=True), 1) if len({n for n, _ in pairs}) > 1 else (0.0, np.mean([t for _, t in pairs])) for name, pairs in x.items()}
    return {"prepare": 0.0, "locate": 0.0, "filter": 0.0, "element": float(line["segments"][0]), "segmenting": float(line["segments"][1] - line["filter"][1]), "load_block": float(line["filter"][0])}


def route_seconds(st: Stored, params: dict, tops: tuple[float, ...] = (2.0, 15.0, 50.0, 85.0), rounds: int = 2) -> dict[str, dict]:
    """Upper end of the value range -> seconds of index work, of every route's reading and of a filtered scan, the best of some rounds, and the choice."""
    out = {}
    routes = ROUTES | {"hybrid": lambda st, rb: access.hybrid(st, rb, params)[1]}
    for top in tops:
        took: dict = {}
        rb = access.held(evaluate(st, Value("value", hi=top)))
        took["index"] = seconds(lambda top=top: access.held(evaluate(st, Value("value", hi=top))))
        for name, route in routes.items():
            if name != "points" or top <= 15:
                took[name] = min(seconds(lambda route=route, rb=rb: emptied(route(st, rb))) for _ in range(rounds))
        took["scan"] = min(seconds(lambda top=top: emptied(access.scan_filter(st, f"value <= {top}"))) for _ in range(rounds))
        out[str(top)] = {k: round(v, 3) for k, v in took.items()} | {"choice": access.hybrid(st, rb, params)[0]}
    return out


def noisy_index(spark: SparkSession, cells: int) -> Stored:
    """An index without stored cells over random values: every block has bits in every bin, so that vectors do not compress away."""
    rows = spark.range(cells).select(F.col("id").alias("pos"), (F.pmod(F.xxhash64("id"), F.lit(3200)) / 100.0).alias("value"))
    g = Grid("noisy", addressed(rows, MOST_BLOCK), (Axis("cell", cells),), ("value",), {}, MOST_BLOCK)
    bins, path = explicit([float(i) for i in range(33)]), f"{checkpoint_dir(spark)}/grids/noisy-{uuid.uuid4().hex}"
    low_level(g, "value", bins).repartitionByRange(48, "block_id").sortWithinPartitions("bin_id", "block_id").write.parquet(path)
    return Stored(spark, g, {"value": bins}, g.cells, spark.read.parquet(path), path)


def stream_seconds(st: Stored, top: float = 15.0) -> dict[str, float]:
    """Streams -> seconds of a delivery over the emulated campus link; 0 reads everything before it sends."""
    _, mbit, rtt = transfer.LINKS[1]
    rb, dest, out = access.held(evaluate(st, Value("value", hi=top))), f"{checkpoint_dir(st.spark)}/large-{uuid.uuid4().hex}", {}
    usable, window = mbit * 1e6 / 8 * transfer.USABLE, transfer.WINDOW_BYTES / (rtt / 1000)
    for k in range(6):
        pace = min(window, usable / max(k, 1))
        out[str(k)] = round(seconds(lambda k=k, pace=pace: transfer.deliver(st, rb, max(k, 1), f"{dest}/{k}", 1, k > 0, bytes_per_second=pace)), 3)
    return out


def measured(spark: SparkSession, cells: int) -> dict:
    t = time.perf_counter()
    st = stored(spark, cells)
    store_s = time.perf_counter() - t
    params = fitted(st)
    scaling = index_seconds(noisy_index(spark, 5 * cells), "value")
    return {"cells": cells, "store_s": round(store_s, 1), "routes": route_seconds(st, params), "index_processes": {str(p): round(s, 3) for p, s in scaling}, "streams": stream_seconds(st)}
