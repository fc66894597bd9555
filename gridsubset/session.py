"""Session helpers: a local session for tests and benchmarks, and shipping this package to executors."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def local(cpus: int | str = "*", memory: str = "8g", **conf) -> SparkSession:
    """A local session with the settings that the tests and the benchmark use."""
    base = {
        "spark.sql.shuffle.partitions": "8", "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.driver.memory": memory,
        "spark.ui.showConsoleProgress": "false", "spark.sql.pyspark.inferNestedDictAsStruct.enabled": "true", "spark.sql.python.filterPushdown.enabled": "true",
    }
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=base | conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship(spark: SparkSession) -> None:
    """Makes this package importable in the Python workers of every executor; once per application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    here = Path(__file__).resolve().parent
    path = os.path.join(tempfile.mkdtemp(), f"{here.name}.zip")
    with zipfile.ZipFile(path, "w") as z:
        for p in sorted(here.rglob("*.py")):
            z.write(p, p.relative_to(here.parent))
    sc.addPyFile(path)
    _shipped.add(sc.applicationId)
