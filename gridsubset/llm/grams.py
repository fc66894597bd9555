"""Numpy over the bytes of whole Arrow batches: words, their hashes, and rolling hashes of bytes.

A batch's texts stay one byte buffer; words and k-byte strings are found for all texts at once, so
there is no Python object per word. Hashes are 64-bit, sums modulo 2**64 of bytes times powers, and
mixed at the end.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = U(0x9E3779B97F4A7C15 | 1)
_rng = np.random.default_rng(20240229)
BYTE = _rng.integers(1, 2**63, 256, dtype=np.int64).astype(U) * U(2) + U(1)
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True
#: ASCII punctuation parts words as well.
PUNCTUATED = BLANK.copy()
PUNCTUATED[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
LINES = np.zeros(256, bool)
LINES[10] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads every bit of 64-bit values over all bits."""
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    return x ^ (x >> U(32))


def powers(n: int, base: np.uint64 = BASE) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    with np.errstate(over="ignore"):
        return np.concatenate([np.ones(1, U), np.full(max(n - 1, 0), base, U)]).cumprod(dtype=U)[:n]


def bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, ends) of a string column, nulls as empty: text i is bytes[ends[i]:ends[i + 1]]."""
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, at, data = column.buffers()
    ends = np.frombuffer(at, np.int64)[column.offset : column.offset + len(column) + 1]
    if data is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[ends[0] : ends[-1]], ends - ends[0]


def slices(batch: pa.RecordBatch, text: int, rows: int, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """The rows of a batch in parts of at most ``rows`` rows and, single longer texts aside, ``most`` bytes of the text column; all rows come."""
    ends, at = bytes_of(batch.column(text))[1], 0
    while at < len(batch):
        upto = min(max(int(np.searchsorted(ends, ends[at] + most, "right")) - 1, at + 1), at + rows, len(batch))
        yield batch.slice(at, upto - at)
        at = upto


FOLDED = BYTE[FOLD]
INVERSE = U(pow(int(BASE), -1, 2**64))


@lru_cache(1)
def scales(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of BASE and of its inverse; ask for few different n, only the last is kept."""
    return powers(n, BASE), powers(n, INVERSE)


def part_hashes(data: np.ndarray, start: np.ndarray, size: np.ndarray, step: int = 1 << 20, value: np.ndarray = BYTE) -> np.ndarray:
    """Hashes of data[start:start + size], parts in ascending order, of bytes (by their ``value``) and size; ``step`` bytes at a time."""
    out = np.zeros(len(start), U)
    a = 0
    while a < len(start):
        z = max(a + 1, int(np.searchsorted(start, start[a] + step)))
        base, stop = int(start[a]), int((start[a:z] + size[a:z]).max())
        up, down = scales(1 << max(21, int(stop - base + 1).bit_length()))
        sums = np.append(U(0), np.cumsum(np.take(value, data[base:stop]) * up[: stop - base]))
        s = start[a:z] - base
        out[a:z] = mix((sums[s + size[a:z]] - sums[s]) * down[s] + size[a:z].astype(U))
        a = z
    return out


def word_hashes(data: np.ndarray, ends: np.ndarray, blank: np.ndarray = BLANK) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first): the words of text i are hashes[first[i]:first[i + 1]]; A-Z lowered; ``blank`` bytes part words."""
    solid = ~blank[data]
    edge = np.zeros(len(data) + 1, bool)  # a new text begins here
    edge[ends] = True
    begins, last = solid.copy(), solid.copy()
    begins[1:] &= ~solid[:-1] | edge[1:-1]
    last[:-1] &= ~solid[1:] | edge[1:-1]
    start, stop = np.flatnonzero(begins), np.flatnonzero(last) + 1
    return part_hashes(data, start, stop - start, value=FOLDED), np.searchsorted(start, ends)


def word_heads(data: np.ndarray, ends: np.ndarray, blank: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first) like word_hashes, but of the first ``size`` bytes of each word, words up to that length left out."""
    rest = data.copy()
    at = np.arange(len(data))
    solid = ~blank[data]
    begins = solid.copy()
    begins[1:] &= ~solid[:-1]
    begins[ends[:-1][ends[:-1] < len(data)]] = solid[ends[:-1][ends[:-1] < len(data)]]
    start = np.maximum.accumulate(np.where(begins, at, 0))
    rest[solid & (at - start >= size)] = 32
    long_ = np.zeros(len(data), bool)
    over = np.flatnonzero(solid & (at - start == size))
    long_[start[over]] = True
    h, first = word_hashes(rest, ends, blank)
    keep = long_[np.flatnonzero(begins)]
    return h[keep], np.append(0, np.cumsum(keep))[first]


def shingles(hashes: np.ndarray, first: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text) of every run of n words; a text of fewer words gives its whole sequence, one without words nothing."""
    count = np.diff(first)
    p = powers(n, U(0xC2B2AE3D27D4EB4F))
    out, text = np.zeros(0, U), np.zeros(0, np.int64)
    if len(hashes) >= n:
        rolled = sum(hashes[j : len(hashes) - n + 1 + j] * p[j] for j in range(n))
        of = np.repeat(np.arange(len(count)), count)
        inside = of[: len(rolled)] == of[n - 1 :]
        out, text = mix(rolled[inside]), of[: len(rolled)][inside]
    short = np.flatnonzero((count > 0) & (count < n))
    if len(short):
        whole = np.array([(hashes[first[i] : first[i + 1]] * p[: count[i]]).sum(dtype=U) for i in short], U)
        out, text = np.concatenate([out, mix(whole + count[short].astype(U))]), np.concatenate([text, short])
        order = np.argsort(text, kind="stable")
        out, text = out[order], text[order]
    return out, text


def sets_of(data: np.ndarray, ends: np.ndarray, n: int = 5) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every text."""
    h, of = shingles(*word_hashes(data, ends), n)
    cuts = np.searchsorted(of, np.arange(len(ends)))
    h = h.copy()
    for a, z in zip(cuts.tolist(), cuts[1:].tolist(), strict=False):
        h[a:z].sort()
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (of[1:] != of[:-1])
    h, of = h[fresh], of[fresh]
    return np.split(h, np.searchsorted(of, np.arange(1, len(ends) - 1))) if len(ends) > 1 else []


def shingle_sets(column: pa.Array, n: int = 5) -> list[np.ndarray]:
    return sets_of(*bytes_of(column), n)
