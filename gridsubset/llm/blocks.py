"""Whole texts packed into compressed blocks, and the exchange that tells blocks which of their keys others hold.

A block is a row of about ``BLOCK_BYTES`` of text (or one longer text) that is written once; steps that need texts again
join small rows to blocks instead of shuffling documents. Keys are 64-bit hashes cut to as many
bits as the input's size needs, sorted, and sent as differences in byte planes.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsubset.llm.grams import U, bytes_of

BLOCK_BYTES, BLOCK_DOCS = 2_000_000, 4000
CODEC = pa.Codec("zstd", compression_level=6)
LAST = 2**63 - 1
PACKED = "block long, ids binary, ends binary, size long, body binary"


@dataclass
class Texts:
    """One block: the bytes of text i are data[ends[i]:ends[i + 1]], its document ids[i] (LAST if null)."""

    block: int
    ids: np.ndarray
    ends: np.ndarray
    data: np.ndarray


def press(b: bytes) -> bytes:
    return CODEC.compress(b, asbytes=True)


def pack(docs: DataFrame) -> DataFrame:
    """Rows of whole texts: block, ids (int64), ends (int64), size, body (compressed bytes)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = TaskContext.get().partitionId() << 28
        for b in batches:
            data, ends = bytes_of(b.column("text"))
            ids = b.column("doc_id").cast(pa.int64()).fill_null(LAST).to_numpy()
            at = 0
            while at < len(ids):
                upto = int(np.searchsorted(ends, ends[at] + BLOCK_BYTES, "right")) - 1
                upto = min(max(upto, at + 1), at + BLOCK_DOCS, len(ids))
                part = data[ends[at] : ends[upto]].tobytes()
                row = (block, ids[at:upto].tobytes(), (ends[at : upto + 1] - ends[at]).tobytes(), len(part), press(part))
                yield table_of([row], ["block", "ids", "ends", "size", "body"])
                at, block = upto, block + 1

    return docs.select("doc_id", "text").mapInArrow(emit, PACKED)


def table_of(rows: list[tuple], names: list[str]) -> pa.RecordBatch:
    """A batch of integer (long) and bytes columns."""
    cols = [pa.array([r[i] for r in rows], pa.binary() if isinstance(rows[0][i], bytes) else pa.int64()) for i in range(len(names))]
    return pa.RecordBatch.from_arrays(cols, names)


def texts(b: pa.RecordBatch) -> Iterator[Texts]:
    for block, ids, ends, size, body in zip(*(b.column(c).to_pylist() for c in ("block", "ids", "ends", "size", "body")), strict=True):
        data = CODEC.decompress(body, size, asbytes=True) if size else b""
        yield Texts(block, np.frombuffer(ids, np.int64), np.frombuffer(ends, np.int64), np.frombuffer(data, np.uint8))


def runs(x: np.ndarray) -> np.ndarray:
    """Where a new value begins."""
    new = np.ones(len(x), bool)
    new[1:] = x[1:] != x[:-1]
    return np.flatnonzero(new)


def squeeze(x: np.ndarray) -> bytes:
    """Integers, best sorted, as compressed byte planes of their differences."""
    d = np.diff(x.astype(U), prepend=U(0))
    return len(x).to_bytes(8, "little") + CODEC.compress(np.ascontiguousarray(d.view(np.uint8).reshape(-1, 8).T).tobytes(), asbytes=True)


def unsqueeze(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    planes = np.frombuffer(CODEC.decompress(b[8:], n * 8, asbytes=True), np.uint8).reshape(8, n) if n else np.zeros((8, 0), np.uint8)
    return np.cumsum(np.ascontiguousarray(planes.T).view(U).ravel(), dtype=U)


def squash(x: np.ndarray) -> bytes:
    """Any array as compressed bytes; its type is the reader's business."""
    return x.nbytes.to_bytes(8, "little") + CODEC.compress(np.ascontiguousarray(x).tobytes(), asbytes=True)


def unsquash(b: bytes, kind) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    return np.frombuffer(CODEC.decompress(b[8:], n, asbytes=True) if n else b"", kind)


class Exchange:
    """Which keys are held more than once. ``keys`` gives a block's keys and the index of each one's owner."""

    def __init__(self, total_bytes: int):
        self.bits = min(62, math.ceil(math.log2(total_bytes + 2)) + 10)
        self.buckets = max(8, total_bytes // 4_000_000)

    def cut(self, key: np.ndarray) -> np.ndarray:
        return key >> U(64 - self.bits)

    def shared(self, packed: DataFrame, keys: Callable[[Texts], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
        """block, held: a list of (bucket, keys) with the cut keys of the block that two or more owners hold anywhere."""
        buckets, cut = U(self.buckets), self.cut

        def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for x in texts(b):
                    key, owner = keys(x)
                    if not len(key):
                        continue
                    key = cut(key)
                    order = np.argsort(key)
                    key, owner = key[order], owner[order]
                    at = runs(key)
                    many = np.minimum.reduceat(owner, at) != np.maximum.reduceat(owner, at)
                    key = key[at]
                    to, rest = key % buckets, key // buckets
                    order = np.argsort(to, kind="stable")
                    to, rest, many = to[order], rest[order], many[order]
                    rest = (rest << U(1)) | many.astype(U)
                    edge = [*runs(to).tolist(), len(to)]
                    yield table_of([(int(to[a]), x.block, squeeze(rest[a:z])) for a, z in zip(edge, edge[1:], strict=False)], ["bucket", "block", "keys"])

        def meet(t: pa.Table) -> pa.Table:
            parts = [unsqueeze(k) for k in t.column("keys").to_pylist()]
            key, of = np.concatenate(parts), np.repeat(np.arange(len(parts)), [len(p) for p in parts])
            order = np.argsort(key)
            key, of = key[order], of[order]
            at = runs(key >> U(1))
            n = np.diff(np.append(at, len(key)))
            keep = np.repeat((n > 1) | (np.maximum.reduceat(key & U(1), at) > 0), n)
            key, of = key[keep] >> U(1), of[keep]
            order = np.lexsort((key, of))
            key, of = key[order], of[order]
            edge = [*runs(of).tolist(), len(of)] if len(of) else [0]
            block, bucket = t.column("block").to_numpy()[of[edge[:-1]]], t.column("bucket").to_numpy()[of[edge[:-1]]]
            return pa.table({"bucket": pa.array(bucket, pa.int64()), "block": pa.array(block, pa.int64()), "keys": pa.array([squeeze(key[a:z]) for a, z in zip(edge, edge[1:], strict=False)], pa.binary())})

        found = packed.mapInArrow(emit, "bucket long, block long, keys binary").groupBy("bucket").applyInArrow(meet, "bucket long, block long, keys binary")
        return found.groupBy("block").agg(F.collect_list(F.struct("bucket", "keys")).alias("held"))

    def among(self, key: np.ndarray, held: list[dict]) -> np.ndarray:
        """Which keys are among those held: a mask."""
        h = np.sort(np.concatenate([unsqueeze(x["keys"]) * U(self.buckets) + U(x["bucket"]) for x in held]))
        k = self.cut(key)
        return h[np.minimum(np.searchsorted(h, k), len(h) - 1)] == k
