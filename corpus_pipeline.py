"""The corpus pipeline: five operators in turn over the documents, each on all that its predecessor kept.

Each stage is written as Parquet in the shared checkpoint folder and read again as the next one's documents. With a ``folder`` of one's own,
a run that stopped goes on after its last finished stage; without one, stages are removed once the last is written. Toxic documents go,
one document of each near-copy group stays, documents with benchmark passages go, secrets are
masked, and what is left is packed into sequences.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from gridsubset.llm import jaccard_tree, packing, secret_scan, spaced_seeds, toxicity
from gridsubset.tables import checkpoint_dir, finished, removed, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_tree.keep_one(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return spaced_seeds.clean(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secret_scan.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_copies", drop_near_copies),
    ("decontamination", drop_benchmark_leaks),
    ("secrets", mask_secrets),
    ("packing", pack_sequences),
]

#: A trained classifier and a tokenizer are no SQL; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str, folder: str | None = None) -> DataFrame:
    """The last stage's rows. ``folder`` keeps the stages of one input, so that a rerun takes up what is finished."""
    docs = table(spark, sf_dir, "documents")
    own = folder or f"{checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        path = f"{own}/{name}"
        if not (folder and finished(spark, path)):
            stage(spark, docs, sf_dir).write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
    if not folder:
        for name, _ in STAGES[:-1]:
            removed(spark, f"{own}/{name}")
    return docs
