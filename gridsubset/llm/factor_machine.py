"""Text quality by a factorisation machine over words, structure and size.

A text's features are its distinct hashed words and one bucket per measure of structure and size (shares of symbols, capitals, digits and line
ends, repeated lines and word triples, word length, counts). Every feature has a weight and a vector of
``RANK``; all pairs of features interact by the product of their vectors. Half of the squared sum less the sum of
squares gives all pairs in time linear in the features. Trained by numpy with Adagrad on at most ``MOST`` labelled rows
that are not held out, the smallest by a hash of doc_id; every text is scored.

Defined cases: null text reads as empty; without rows to learn from all scores are 0.5; repeated rows each get a row; a null doc_id is held out by
the crc32 of the empty string; an empty table gives no rows; columns besides doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.llm.grams import LINES, PUNCTUATED, U, bytes_of, shingles, slices, word_hashes
from gridsubset.llm.labelled import Sparse, best_cut, first_by_hash, held_out, sample, sigmoid
from gridsubset.session import ship
from gridsubset.tables import table

WORD_BUCKETS, STEPS, RANK = 1 << 16, 32, 8
MOST, EPOCHS, BATCH, RATE, LEAST_STEPS = 12_000, 12, 256, 0.05, 300
CUT = 0.3
MEASURES = 12
SIZE = WORD_BUCKETS + MEASURES * STEPS


def _mask(chars: bytes) -> np.ndarray:
    m = np.zeros(256, bool)
    m[list(chars)] = True
    return m


SYMBOL, CAPITAL, DIGIT, MARK = _mask(b"#*$%&|<>"), _mask(bytes(range(65, 91))), _mask(b"0123456789"), _mask(b"!?")


def _distinct(h: np.ndarray, of: np.ndarray, n: int) -> np.ndarray:
    """Distinct values per text."""
    order = np.lexsort((h, of))
    h, of = h[order], of[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (of[1:] != of[:-1])
    return np.bincount(of[new], minlength=n)


def measures(data: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """One row per text, one bucket number below STEPS per measure."""
    n = len(ends) - 1
    upto = lambda mask: np.append(0, np.cumsum(mask[data]))[ends]
    count = lambda mask: np.diff(upto(mask))
    size = np.diff(ends)
    words, first = word_hashes(data, ends)
    n_words = np.diff(first)
    of = np.repeat(np.arange(n), n_words)
    triple, of3 = shingles(words, first, 3)
    n3 = np.bincount(of3, minlength=n)
    lines, first_line = word_hashes(data, ends, LINES)
    n_lines = np.diff(first_line)
    share = lambda a, b, scale=1.0: np.clip(np.sqrt(a / np.maximum(b, 1) * scale) * (STEPS - 1), 0, STEPS - 1)
    log = lambda a: np.clip(np.log2(a + 1) * 2, 0, STEPS - 1)
    return np.stack([
        log(n_words), log(n_lines), share(count(SYMBOL), size), share(count(CAPITAL), size), share(count(DIGIT), size), share(count(MARK), size),
        share(n_lines - _distinct(lines, np.repeat(np.arange(n), n_lines), n), n_lines), share(n3 - _distinct(triple, of3, n), n3),
        share(_distinct(words, of, n), n_words), np.clip(size / np.maximum(n_words, 1) * 2, 0, STEPS - 1), share(n_lines, n_words), log(size),
    ], axis=1).astype(np.int64)


def features(column: pa.Array) -> Sparse:
    data, ends = bytes_of(column)
    n = len(column)
    h, first = word_hashes(data, ends, PUNCTUATED)
    of = np.repeat(np.arange(n), np.diff(first))
    m = measures(data, ends) + WORD_BUCKETS + np.arange(MEASURES) * STEPS
    key = np.unique(np.concatenate([of * SIZE + (h % U(WORD_BUCKETS)).astype(np.int64), (np.arange(n)[:, None] * SIZE + m).ravel()]))
    return Sparse(key % SIZE, np.searchsorted(key // SIZE, np.arange(n + 1)))


def _scale(cols: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
    """Structure counts 1; the words of a text share a length of 1."""
    word = cols < WORD_BUCKETS
    many = np.bincount(row[word], minlength=n)
    return np.where(word, 1 / np.sqrt(np.maximum(many[row], 1)), 1.0)


def predict(w: np.ndarray, v: np.ndarray, b: float, cols: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(score, sums of vectors, scales) of n rows."""
    x = _scale(cols, row, n)
    part = v[cols] * x[:, None]
    sums = np.stack([np.bincount(row, part[:, f], n) for f in range(RANK)], axis=1)
    pairs = 0.5 * ((sums**2).sum(1) - np.bincount(row, (part**2).sum(1), n))
    return b + np.bincount(row, w[cols] * x, n) + pairs, sums, x


def gradients(w: np.ndarray, v: np.ndarray, b: float, cols: np.ndarray, row: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """(features met, slopes of their weights, of their vectors, of the intercept) of the mean logistic loss."""
    z, sums, scale = predict(w, v, b, cols, row, len(y))
    g = (sigmoid(z) - y) / len(y)
    used, at = np.unique(cols, return_inverse=True)
    own = g[row] * scale
    gv = np.stack([np.bincount(at, own * (sums[row, f] - v[cols, f] * scale), len(used)) for f in range(RANK)], axis=1)
    return used, np.bincount(at, own, len(used)), gv, float(g.sum())


def learn(x: Sparse, y: np.ndarray, epochs: int = EPOCHS, seed: int = 3) -> tuple[np.ndarray, np.ndarray, float]:
    rng = np.random.default_rng(seed)
    w, v = np.zeros(SIZE), rng.normal(0, 0.02, (SIZE, RANK))
    share = min(max(y.mean(), 0.01), 0.99)
    b = float(np.log(share / (1 - share)))
    seen, seen_v, seen_b = np.full(SIZE, 1e-6), np.full((SIZE, RANK), 1e-6), 1e-6
    for _ in range(max(epochs, LEAST_STEPS * BATCH // max(len(y), 1))):
        order = rng.permutation(len(y))
        for i in np.split(order, range(BATCH, len(order), BATCH)):
            used, gw, gv, gb = gradients(w, v, b, *x.rows(i), y[i])
            gw, gv = gw + 1e-6 * w[used], gv + 1e-5 * v[used]
            seen[used] += gw**2
            seen_v[used] += gv**2
            w[used] -= RATE * gw / np.sqrt(seen[used])
            v[used] -= RATE * gv / np.sqrt(seen_v[used])
            seen_b += gb**2
            b -= RATE * gb / np.sqrt(seen_b)
    return w, v, b


def train(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray, float]:
    mine = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & ~held_out())
    mine = mine.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("quality").cast("int")).alias("y"))
    x, y = sample(docs, first_by_hash(mine, MOST, 4), features)
    if not len(y):
        return np.zeros(SIZE), np.zeros((SIZE, RANK)), 0.0
    w, v, b = learn(x, y)
    if 0 < y.mean() < 1:
        # The score CUT goes to the middle between the labels where they are parted best.
        z = np.concatenate([predict(w, v, 0.0, *x.rows(i), len(i))[0] for i in np.split(np.arange(len(y)), range(BATCH, len(y), BATCH))])
        b = float(np.log(CUT / (1 - CUT))) + best_cut(-z, 1 - y)
    return w.astype(np.float32), v.astype(np.float32), b


def _score(model, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    w, v, b = model.value
    for whole in batches:
        for part in slices(whole, whole.schema.get_field_index("text"), 300):
            x = features(part.column("text"))
            cols, row = x.rows(np.arange(len(x)))
            s = sigmoid(predict(w, v, b, cols, row, len(x))[0])
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(s.astype(float)), pa.array((s >= CUT).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    ship(docs.sparkSession)
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels))  # SIZE weights and vectors
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), "text")
    return rows.mapInArrow(partial(_score, model), "doc_id long, held_out boolean, score double, predicted int")


def op7_factor_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
