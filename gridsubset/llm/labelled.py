"""Bounded labelled samples as sparse features, and numpy helpers for classifiers over them."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.llm.grams import slices
from gridsubset.tables import cut

FOLDS = 5


def held_out() -> Column:
    """Whether a row is held out: no label of such a row is learned."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % FOLDS == 0


@dataclass
class Sparse:
    """Feature numbers of row i: cols[start[i]:start[i + 1]]; ``value`` scales a row's features."""

    cols: np.ndarray
    start: np.ndarray

    def __len__(self) -> int:
        return len(self.start) - 1

    def rows(self, i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(cols, which of i) of the rows i."""
        n = self.start[i + 1] - self.start[i]
        ends = np.cumsum(n)
        at = np.arange(ends[-1] if len(ends) else 0) + np.repeat(self.start[i] - (ends - n), n)
        return self.cols[at], np.repeat(np.arange(len(i)), n)

    def parts(self, i: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
        """(cols, which of them, how many) of the rows i, at most ``most`` rows at a time."""
        for k in range(0, len(i), most):
            part = i[k : k + most]
            yield *self.rows(part), len(part)


#: Bytes of features that the driver takes at most; rows beyond them, in the order of a hash of doc_id, are not learned from.
MOST_BYTES = 64 << 20


def sample(docs: DataFrame, chosen: DataFrame, features: Callable[[pa.Array], Sparse]) -> tuple[Sparse, np.ndarray]:
    """Features and labels of the rows in ``chosen`` (doc_id, y; a bounded table), gathered on the driver."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in slices(b, b.schema.get_field_index("text"), 1000):
                x = features(part.column("text"))
                body = [x.cols[a:z].astype(np.uint32).tobytes() for a, z in zip(x.start, x.start[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("y"), pa.array(body, pa.binary())], ["doc_id", "y", "x"])

    rows = cut(docs.join(F.broadcast(chosen), "doc_id").select("doc_id", "y", "text").mapInArrow(emit, "doc_id long, y int, x binary"))
    if (rows.agg(F.sum(F.octet_length("x").cast("long"))).first()[0] or 0) > MOST_BYTES:
        order = W.orderBy(F.xxhash64("doc_id", "y"), "doc_id", "y", "x")  # as few rows as were chosen
        rows = rows.select("*", F.sum(F.octet_length("x")).over(order).alias("upto")).where(F.col("upto") <= MOST_BYTES)
    return gathered(rows.select("doc_id", "y", F.xxhash64("x").alias("h"), "x").toArrow().to_batches())


def gathered(batches: list[pa.RecordBatch]) -> tuple[Sparse, np.ndarray]:
    """Features (x, bytes of 32-bit numbers) and labels in the order of doc_id, y and h. The list is emptied: a batch goes as soon as its features are
    copied, into an array of 32-bit numbers, so nothing lies twice in memory but one batch."""

    def edges(b: pa.RecordBatch) -> np.ndarray:
        x = b.column("x").cast(pa.large_binary())
        return np.frombuffer(x.buffers()[1], np.int64)[x.offset : x.offset + len(x) + 1] // 4

    batches[:] = [b for b in batches if len(b)]
    none = np.zeros(0, np.int64)
    ids, y, h = (np.concatenate([none, *[b.column(c).to_numpy() for b in batches]]) for c in ("doc_id", "y", "h"))
    order = np.lexsort((h, y, ids))
    size = np.concatenate([none, *[np.diff(edges(b)) for b in batches]])
    start = np.concatenate([[0], np.cumsum(size[order])]).astype(np.int64)
    to = np.zeros(len(order), np.int64)
    to[order] = start[:-1]
    cols, at = np.zeros(start[-1], np.uint32), len(order)
    while batches:
        b = batches.pop()
        e, data = edges(b), b.column("x").buffers()[2]
        flat = np.zeros(0, np.uint32) if data is None else np.frombuffer(data, np.uint32, e[-1])
        at -= len(b)
        for a, z, k in zip(e.tolist(), e[1:].tolist(), to[at : at + len(b)].tolist(), strict=False):
            cols[k : k + z - a] = flat[a:z]
    pa.default_memory_pool().release_unused()
    return Sparse(cols, start), y[order]


def first_by_hash(ids: DataFrame, most: int, salt: int) -> DataFrame:
    """At most ``most`` rows, the same ones in every run."""
    return ids.orderBy(F.xxhash64("doc_id", F.lit(salt)), "doc_id").limit(most)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def best_cut(z: np.ndarray, y: np.ndarray) -> float:
    """The score above which labels 1 give the best F1; the middle between the scores at the cut."""
    order = np.argsort(-z)
    hits = np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, len(z) + 1) + max(y.sum(), 1))
    k = int(f1.argmax())
    return float((z[order[k]] + z[order[min(k + 1, len(z) - 1)]]) / 2)
