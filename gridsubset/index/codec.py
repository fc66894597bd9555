"""Bits of native bitmaps, natively and by Arrow functions: positions, runs, and compressed encodings.

Encodings are chosen by density: ``sparse`` 16-bit offsets, ``runs`` of start and length, ``words`` (word-aligned hybrid: 31-bit
literals and fills), or ``dense`` bytes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BYTES = 4096


def test_bit(bm: Column, bit: Column) -> Column:
    """Whether a bit is set: the byte is cut out and tested natively; bytes count bits from the low end."""
    byte = F.conv(F.hex(F.substring(bm, (F.floor(bit / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte, F.pmod(bit, F.lit(8)).cast("int")) == 1


def positions(rb: DataFrame, block_len: int) -> DataFrame:
    """block_id, pos of every set bit, natively."""
    return rb.select("block_id", "bm", F.explode(F.sequence(F.lit(0), F.lit(block_len - 1))).alias("bit")).where(test_bit(F.col("bm"), F.col("bit").cast("long"))).select("block_id", (F.col("block_id") * block_len + F.col("bit")).alias("pos"))


def bits(b: bytes) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little"))


def runs_of(b: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(starts, lengths) of the runs of set bits."""
    edge = np.diff(np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little").astype(np.int8), prepend=0, append=0)
    start = np.flatnonzero(edge == 1)
    return start, np.flatnonzero(edge == -1) - start


def from_bits(at: np.ndarray) -> bytes:
    b = np.zeros(BYTES * 8, np.uint8)
    b[at] = 1
    return np.packbits(b, bitorder="little").tobytes()


def encode_words(b: bytes) -> bytes:
    """Word-aligned hybrid: 31-bit literals (top bit 0) and fills (top bit 1, then the bit, then the number of words)."""
    plain = np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little")
    plain = np.append(plain, np.zeros(-len(plain) % 31, np.uint8)).reshape(-1, 31)
    words = (plain.astype(np.uint32) << np.arange(31, dtype=np.uint32)).sum(1, dtype=np.uint32)
    kind = np.where(words == 0, 0, np.where(words == 0x7FFFFFFF, 1, 2))
    new = np.ones(len(words), bool)
    new[1:] = (kind[1:] != kind[:-1]) | (kind[1:] == 2)
    at = np.flatnonzero(new)
    n = np.diff(np.append(at, len(words))).astype(np.uint32)
    return np.where(kind[at] == 2, words[at], np.uint32(1 << 31) | (kind[at].astype(np.uint32) << np.uint32(30)) | n).astype("<u4").tobytes()


def decode_words(b: bytes) -> bytes:
    w = np.frombuffer(b, "<u4")
    fill = (w >> np.uint32(31)) == 1
    n = np.where(fill, w & np.uint32((1 << 30) - 1), 1)
    value = np.where(fill, np.where((w >> np.uint32(30)) & np.uint32(1), np.uint32(0x7FFFFFFF), np.uint32(0)), w)
    words = np.repeat(value, n)
    return np.packbits(((words[:, None] >> np.arange(31, dtype=np.uint32)) & np.uint32(1)).astype(np.uint8).ravel()[: BYTES * 8], bitorder="little").tobytes()


def encode(b: bytes) -> tuple[str, bytes]:
    """(encoding, bytes): the smallest of the four."""
    start, length = runs_of(b)
    made = {"runs": np.stack([start, length - 1], 1).astype("<u2").tobytes(), "words": encode_words(b), "dense": b}
    if int(length.sum()) * 2 < BYTES:
        made["sparse"] = bits(b).astype("<u2").tobytes()
    return min(made.items(), key=lambda kv: len(kv[1]))


def decode(kind: str, b: bytes) -> bytes:
    if kind == "dense":
        return bytes(b)
    if kind == "words":
        return decode_words(b)
    if kind == "sparse":
        return from_bits(np.frombuffer(b, "<u2"))
    pairs = np.frombuffer(b, "<u2").astype(np.int64).reshape(-1, 2)
    edge = np.zeros(BYTES * 8 + 1, np.int64)
    np.add.at(edge, pairs[:, 0], 1)
    np.add.at(edge, pairs[:, 0] + pairs[:, 1] + 1, -1)
    return np.packbits(np.cumsum(edge)[:-1].astype(np.uint8), bitorder="little").tobytes()


def encoded(index: DataFrame) -> DataFrame:
    """The index with ``encoding`` and compressed ``bm``."""
    from gridsubset.session import ship

    ship(index.sparkSession)
    keep = [c for c in index.columns if c != "bm"]

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [encode(x) for x in b.column("bm").to_pylist()]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in keep], pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.binary())], [*keep, "encoding", "bm"])

    kinds = ", ".join(f"`{n}` {t}" for n, t in index.dtypes if n != "bm")
    return index.mapInArrow(emit, f"{kinds}, encoding string, bm binary")


def decoded(index: DataFrame) -> DataFrame:
    """Back to native bitmaps."""
    from gridsubset.session import ship

    ship(index.sparkSession)
    keep = [c for c in index.columns if c not in ("bm", "encoding")]

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [decode(k, x) for k, x in zip(b.column("encoding").to_pylist(), b.column("bm").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in keep], pa.array(made, pa.binary())], [*keep, "bm"])

    kinds = ", ".join(f"`{n}` {t}" for n, t in index.dtypes if n in keep)
    return index.mapInArrow(emit, f"{kinds}, bm binary")


def run_rows(rb: DataFrame, block_len: int) -> DataFrame:
    """block_id, start, len (positions) of every run inside its block, by an Arrow function without exploding bits."""
    from gridsubset.session import ship

    ship(rb.sparkSession)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [runs_of(x) for x in b.column("bm").to_pylist()]
            block = b.column("block_id").to_numpy()
            n = [len(s) for s, _ in found]
            none = np.zeros(0, np.int64)
            start = np.concatenate([*[s for s, _ in found], none]).astype(np.int64) + np.repeat(block, n) * block_len
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(block, n)), pa.array(start), pa.array(np.concatenate([*[x for _, x in found], none]).astype(np.int64))], ["block_id", "start", "len"])

    return rb.select("block_id", "bm").mapInArrow(emit, "block_id long, start long, len long")
