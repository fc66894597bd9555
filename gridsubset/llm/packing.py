"""Packing token sequences by sums of squares.

Texts become ids of a byte-level vocabulary plus an end id. Only texts longer than a sequence are cut: into full pieces after
a shorter first one. Pieces are dealt at random into groups of about ``GROUP``; a group is packed from long to short.
A piece goes to the open bin, by its residual gap, that leaves the smallest sum over gaps of squared
counts of open bins; ties go to the smallest gap, and a bin is opened only when no open one has room. The state is one counter
per gap, so the work per piece does not grow with the group. A group wastes a few bins at its end, under
0.1 % of the sequences at this size; sequence ids hold the group and the bin's number.

Ids are those of the ``tokenizers`` file: its vocabulary is applied by the ``tiktoken`` encoder, which
gives the same ids faster; texts with a special token's string or longer than ``LONG`` go through ``tokenizers`` itself.

Defined cases: null text reads as empty and packs its end id; repeated rows each get pieces; a null doc_id
stays null; an empty table gives no rows; columns besides doc_id and text are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.session import ship
from gridsubset.tables import cut, table

LENGTH, END, GROUP = 1024, 2, 10_000
LONG = 1_000_000
#: How the byte-level vocabulary splits texts before merging.
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def vocabulary_path() -> str:
    from gridsubset import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _letters() -> dict[str, int]:
    """The printable letter of each byte in the vocabulary file: itself where it is printable, else the next free one."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


@lru_cache(2)
def encoder(path: str) -> Callable[[str], list[int]]:
    """text -> ids, for byte-level vocabulary files of ``tokenizers``."""
    import tiktoken
    from tokenizers import Tokenizer

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    special = [t["content"] for t in spec["added_tokens"]]
    letters = _letters()
    ranks = {bytes(letters[c] for c in w): i for w, i in spec["model"]["vocab"].items() if w not in special}
    quick = tiktoken.Encoding("byte level", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})
    slow = Tokenizer.from_file(path)

    def encode(text: str) -> list[int]:
        if len(text) > LONG or any(s in text for s in special):
            return slow.encode(text, add_special_tokens=False).ids
        return quick.encode_ordinary(text)

    return encode


def pieces(docs: DataFrame, path: str, length: int = LENGTH, end: int = END) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for b in batches:
            rows = []
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
                ids = np.array([*encode(text or ""), end], "<u4")
                first = len(ids) % length or length
                for k, at in enumerate([0, *range(first, len(ids), length)]):
                    part = ids[at : at + (length if k else first)]
                    rows.append((doc, k, at, len(part), zlib.crc32(part.tobytes())))
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], kinds[c]) for c in range(5)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(emit, PIECES)


def place(sizes: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of every piece, taken in the order given."""
    open_ = np.zeros(length + 1, np.int64)
    stacks: list[list[int]] = [[] for _ in range(length + 1)]
    number, offset, bins = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64), 0
    for i, s in enumerate(sizes.tolist()):
        # Change of the sum of squares when a bin of gap g (from s on) becomes one of gap g - s.
        change = 1 - 2 * open_[s:length]
        change[1:] += 2 * open_[1 : length - s] + 1
        change[open_[s:length] == 0] = np.iinfo(np.int64).max
        k = int(change.argmin()) if len(change) else 0
        if s < length and open_[s + k]:
            gap = s + k
            b = stacks[gap].pop()
            open_[gap] -= 1
        else:
            gap, b, bins = length, bins, bins + 1
        number[i], offset[i] = b, length - gap
        if gap > s:
            stacks[gap - s].append(b)
            open_[gap - s] += 1
    return number, offset


def pack_pieces(found: DataFrame, n: int, length: int = LENGTH) -> DataFrame:
    """Adds sequence_id and offset to the pieces; ``n`` is about how many there are."""
    groups = max(1, n // GROUP)

    def one(t: pa.Table) -> pa.Table:
        t = t.sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending")])
        number, offset = place(t.column("length").to_numpy(), length)
        seq = (t.column("g").to_numpy().astype(np.int64) << 32) | number
        return t.drop_columns(["g"]).append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(offset))

    # Equal rows are told apart by their place, so that many of them spread; the pieces were written, so places stay the same.
    dealt = found.withColumn("g", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(groups)).cast("int"))
    return dealt.groupBy("g").applyInArrow(one, f"{PIECES}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    ship(docs.sparkSession)
    found = cut(pieces(docs, path or vocabulary_path()))
    return pack_pieces(found, found.count())


def op9_sum_of_squares(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
