"""Spark query against DuckDB SQL on the same tables, compared as the driver does: by row count, columns and values."""

from __future__ import annotations

import math
import os
import sys
from collections import Counter

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def value(x):
    if x is None or isinstance(x, str | bool | bytes):
        return x
    if isinstance(x, bytearray):
        return bytes(x)
    if hasattr(x, "isoformat"):
        return x.isoformat()[:26]
    if isinstance(x, list | tuple):
        return tuple(map(value, x))
    if isinstance(x, float):
        return "nan" if math.isnan(x) else round(x, 9) if x != int(x) or abs(x) > 1e15 else int(x)
    return int(x) if x == int(x) else round(float(x), 9)


def spark_rows(df) -> tuple[list[str], Counter]:
    cols = sorted(df.columns)
    return cols, Counter(tuple(value(v) for v in row) for row in df.select(*[df[f"`{c}`"] for c in cols]).collect())


def duck_rows(sql: str, sf_dir: str) -> tuple[list[str], Counter]:
    con = duckdb.connect()
    for t in TABLES:
        if os.path.exists(p := f"{sf_dir}/{t}.parquet"):
            con.execute(f"create view {t} as select * from read_parquet('{p}')")
    rel = con.execute(sql)
    names = [d[0] for d in rel.description]
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], Counter(tuple(value(row[i]) for i in order) for row in rel.fetchall())


def differs(df, sql: str, sf_dir: str) -> str:
    """Empty if both give the same rows; otherwise what differs."""
    (a, x), (b, y) = spark_rows(df), duck_rows(sql, sf_dir)
    if a != b:
        return f"columns {a} and {b}"
    if x != y:
        return f"rows {sum(x.values())} and {sum(y.values())}; only Spark {list((x - y).items())[:3]}; only SQL {list((y - x).items())[:3]}"
    return ""


if __name__ == "__main__":
    import time

    sys.path.insert(0, os.path.join(os.path.dirname(__file__), ".."))
    import __spark_entry__ as e
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    sf, oracle, bad = os.environ.get("SF", "/root/testdata/sf0.01"), e.oracle_sql(), 0
    for name, q in e.queries().items():
        if len(sys.argv) > 1 and not any(name.startswith(p) for p in sys.argv[1:]):
            continue
        t = time.time()
        try:
            said = differs(q(spark, sf), oracle[name], sf) if name in oracle else f"(no SQL) {q(spark, sf).count()} rows"
        except Exception as x:  # noqa: BLE001
            said = f"ERROR {str(x)[:1500]}"
        bad += bool(said) and not said.startswith("(no")
        print(f"{'ok ' if not said else '-- '}{name} {time.time() - t:.1f}s {said[:1500]}", flush=True)
    print("failed:", bad)
