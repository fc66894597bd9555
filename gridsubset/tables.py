"""Reading the given tables and cutting lineage; used by every query."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The Parquet table ``name`` under ``sf_dir``, by Spark's own reader (any store)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared checkpoint folder that the session names. A local session without one uses a local folder; a cluster must name one."""
    own = spark.conf.get("spark.checkpoint.dir", None)
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    if not own and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    path = own or os.path.join(tempfile.gettempdir(), "checkpoints")
    spark.sparkContext.setCheckpointDir(path)
    return path


def removed(spark: SparkSession, path: str) -> None:
    """Deletes a folder that this package wrote, on whatever store it lies."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def finished(spark: SparkSession, path: str) -> bool:
    """Whether a job has written all of a folder."""
    p = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and written to the shared checkpoint folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """``df`` computed once as Parquet in the shared checkpoint folder. Unlike a checkpoint, which keeps the estimated sizes of its plan, it has
    the size of its files, so that loops do not multiply estimates from round to round."""
    path = f"{checkpoint_dir(df.sparkSession)}/written-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Rows that a side of a join may have to be broadcast; they hold ids and short lists.
MOST_BROADCAST = 200_000


def bounded(df: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """``df``, written and counted; marked for broadcast only if it has at most ``most`` rows."""
    held = cut(df)
    return F.broadcast(held) if held.count() <= most else held
