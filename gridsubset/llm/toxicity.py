"""Toxicity by non-negative positive-unlabelled learning.

A linear classifier over distinct hashed words and word beginnings is trained by numpy from confirmed toxic texts and unlabelled ones. The risk on
negatives is estimated as the unlabelled risk less the class prior times the positives' risk of being called negative;
where a batch's estimate falls below zero, the step goes against it, so it cannot overfit below zero. The prior is the share of
toxic rows among labels that may be learned; beyond that share, no label 0 is used. The unlabelled set is a sample of all documents that are not held out, toxic ones among them,
whatever their labels. The score of 0.5 lies where the F1 that the prior, held-back positives and the unlabelled texts imply is best.
Training data are at most ``MOST_TOXIC`` toxic and ``MOST_UNLABELLED`` unlabelled rows, the smallest by a hash of doc_id, none of them held out; every text is scored.

Defined cases: null or empty text scores the intercept; without any toxic row to learn from all scores are 0; repeated rows each get a
row; a null doc_id is held out by the crc32 of the empty string; an empty table gives no rows; columns besides doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.llm.grams import PUNCTUATED, U, bytes_of, slices, word_hashes, word_heads
from gridsubset.llm.labelled import Sparse, first_by_hash, held_out, sample, sigmoid
from gridsubset.session import ship
from gridsubset.tables import cut, table

BUCKETS = 1 << 18
MOST_TOXIC, MOST_UNLABELLED = 4000, 20_000
#: One of this many positives is held back from learning to place the cut, where there are enough.
BACK, LEAST_BACK = 5, 3
EPOCHS, BATCH, RATE, STEPS = 20, 1024, 0.1, 400
HEAD = 6


def features(column: pa.Array) -> Sparse:
    """The distinct buckets of every text's words and of the first bytes of its longer words."""
    data, ends = bytes_of(column)
    h, first = word_hashes(data, ends, PUNCTUATED)
    head, first_head = word_heads(data, ends, PUNCTUATED, HEAD)
    of = np.concatenate([np.repeat(np.arange(len(column)), np.diff(f)) for f in (first, first_head)])
    key = np.unique(of * BUCKETS + (np.concatenate([h, head ^ U(0x5BD1E995)]) % U(BUCKETS)).astype(np.int64))
    return Sparse(key % BUCKETS, np.searchsorted(key // BUCKETS, np.arange(len(column) + 1)))


def risk(toxic: np.ndarray, other: np.ndarray, prior: float) -> tuple[float, np.ndarray]:
    """(estimated risk on negatives, gradient by the logits of toxic then unlabelled rows) from their scores.

    The gradient is that of the whole risk, or against the risk on negatives where its estimate is below zero.
    """
    negative = -np.log1p(-other + 1e-12).mean() + prior * np.log1p(-toxic + 1e-12).mean()
    if negative >= 0:
        return negative, np.concatenate([np.full(len(toxic), -prior / len(toxic)), other / len(other)])
    return negative, np.concatenate([prior * toxic / len(toxic), -other / len(other)])


def learn(x: Sparse, y: np.ndarray, prior: float, epochs: int = EPOCHS, batch: int = BATCH, seed: int = 1) -> tuple[np.ndarray, float]:
    """(weights, intercept) from rows with y 1 (toxic) or 0 (unlabelled), by proximal Adagrad on the non-negative risk."""
    toxic, other = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    w, b = np.zeros(BUCKETS), float(np.log(prior / (1 - prior)))
    seen, seen_b = np.full(BUCKETS, 1e-8), 1e-8
    shrink = min(max(4 / max(len(y), 1), 3e-4), 1e-3)
    rng = np.random.default_rng(seed)
    for _ in range(max(STEPS, epochs * (len(other) // batch))):
        p, u = rng.choice(toxic, min(len(toxic), batch // 2)), rng.choice(other, min(len(other), batch))
        cols, row = x.rows(np.concatenate([p, u]))
        s = sigmoid(b + np.bincount(row, w[cols], len(p) + len(u)))
        _, g = risk(s[: len(p)], s[len(p) :], prior)
        step = np.bincount(cols, g[row], BUCKETS)
        k = np.flatnonzero(step)
        seen[k] += step[k] ** 2
        rate = RATE / np.sqrt(seen[k])
        moved = w[k] - rate * step[k]
        w[k] = np.sign(moved) * np.maximum(np.abs(moved) - rate * shrink, 0)
        seen_b += g.sum() ** 2
        b -= RATE / np.sqrt(seen_b) * g.sum()
    return w, b


def implied_cut(toxic: np.ndarray, other: np.ndarray, prior: float) -> float:
    """The logit at which the F1 implied by positives, unlabelled rows and prior is best: precision is prior * recall / share of unlabelled rows above."""
    z = np.unique(np.concatenate([toxic, other]))
    above = lambda v: 1 - np.searchsorted(np.sort(v), z) / len(v)
    recall = above(toxic)
    k = int((2 * prior * recall / (prior + above(other))).argmax())
    return float((z[k] + z[max(k - 1, 0)]) / 2)


def train(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, float]:
    """Weights and intercept, learned from confirmed positives and unlabelled documents."""
    mine = cut(labels.where(F.col("doc_id").isNotNull() & ~held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), "toxic"))
    total, toxic = mine.agg(F.count("toxic"), F.sum(F.col("toxic").cast("long"))).first()
    if not toxic:
        return np.zeros(BUCKETS), -30.0
    prior = min(max(toxic / total, 1e-3), 0.9)
    positive = first_by_hash(mine.where("toxic = 1").select("doc_id").distinct(), MOST_TOXIC, 1).select("doc_id", F.lit(1).alias("y"))
    every = docs.where(F.col("doc_id").isNotNull() & ~held_out()).select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    unlabelled = first_by_hash(every, MOST_UNLABELLED, 3).select("doc_id", F.lit(0).alias("y"))
    x, y = sample(docs, positive.unionAll(unlabelled), features)
    if not (y == 1).any() or not (y == 0).any():
        return np.zeros(BUCKETS), -30.0
    back = np.flatnonzero(y == 1)[::BACK]
    if len(back) < LEAST_BACK:
        back = np.flatnonzero(y == 1)
        w, _ = learn(x, y, prior)
    else:
        rest = y.copy()
        rest[back] = -1
        w, _ = learn(x, rest, prior)
    logits = lambda i: np.concatenate([np.bincount(r, w[c], n) for c, r, n in x.parts(i, BATCH)])
    return w, -implied_cut(logits(back), logits(np.flatnonzero(y == 0)), prior)


def _score(model, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    w, b = model.value
    for whole in batches:
        for part in slices(whole, whole.schema.get_field_index("text"), 500):
            x = features(part.column("text"))
            cols, row = x.rows(np.arange(len(x)))
            s = sigmoid(b + np.bincount(row, w[cols], len(x)))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    ship(docs.sparkSession)
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels))  # BUCKETS weights
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), "text")
    return rows.mapInArrow(partial(_score, model), "doc_id long, held_out boolean, score double, predicted int")


def op5_positive_unlabelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that are not predicted toxic, their columns unchanged; scored in the same scan."""
    ship(docs.sparkSession)
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels))

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, b = model.value
        for whole in batches:
            for part in slices(whole, text, 500):
                x = features(part.column(text))
                cols, row = x.rows(np.arange(len(x)))
                yield part.filter(pa.array(sigmoid(b + np.bincount(row, w[cols], len(x))) < 0.5))

    text, plain = docs.columns.index("text"), docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])  # whatever the names are
    return plain.mapInArrow(emit, plain.schema).toDF(*docs.columns)
