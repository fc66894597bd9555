"""Exact substring deduplication over sampled suffixes, range-partitioned by their leading bytes.

Every 50-byte string (window) of every text is judged, without sorting every suffix. A window's
anchor is the place of its smallest ``SEED``-byte hash: equal windows have equal anchors, and
neighbouring windows mostly share one, so a text becomes about one stretch of windows per 18 bytes.

1. Texts are packed into compressed blocks, written once; later steps read blocks.
2. Each block sends the distinct hashes of its anchors to hash buckets, which return those that more
   than one document holds. Most stretches end here.
3. The remaining stretches, distinct within a block, go to ranges of their leading bytes at the
   anchor; splitters come from a bounded sample of blocks. A task sorts all windows of its stretches
   as suffixes by 8-byte words: a multikey sort that moves on only where a group is not yet alone and
   re-sorts only groups whose next words differ. Every window's smallest document is read off its group.
   Splitters are whole ``SEED``-byte prefixes, so two suffixes on different sides of a boundary differ
   within these bytes and no equal windows are parted.
4. Each block gets the verdicts on its stretches and writes the rows of its documents.

A passage that a third of all documents hold costs one stretch per block, not one per document.
Windows are compared byte by byte; 64-bit hashes only pick candidates and collapse equal
stretches inside one block. Memory per task is about 30 times a block (``BLOCK_BYTES``, or one longer text).

Defined cases: null text reads as empty; texts under 50 bytes lose nothing; repeated rows of a doc_id each get
a row and do not remove each other; a null doc_id sorts after all others; an empty table gives no rows; columns besides
doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.llm.blocks import LAST, Exchange, Texts, pack, runs, squash, table_of, texts, unsquash
from gridsubset.llm.grams import BYTE, U, mix, part_hashes, scales
from gridsubset.session import ship
from gridsubset.tables import cut, table

WINDOW, SEED = 50, 16
SPREAD = WINDOW - SEED + 1
SLICE = 1 << 16
PLACE = U((1 << 20) - 1)
SPREADER = U(0xD6E8FEB86659FD93)
SAMPLE_BLOCKS = 16


class Block:
    """The stretches of one block: windows start[i]..last[i] share the anchor at[i] and lie in document of[i]."""

    def __init__(self, x: Texts):
        self.ids, self.ends, self.data = x.ids, x.ends, x.data
        size = len(x.data)
        n = size - WINDOW + 1
        self.start = self.last = self.at = self.of = np.zeros(0, np.int64)
        if n < 1:
            return
        scale, self.back = scales(1 << max(21, (size + 1).bit_length()))
        self.sums = np.zeros(size + 1, U)
        np.cumsum(np.take(BYTE, self.data) * scale[:size], out=self.sums[1:])
        step = np.zeros(size + 1, np.int32)  # windows that reach over a text's end are none
        np.add.at(step, np.maximum(self.ends[1:] - WINDOW + 1, self.ends[:-1]), 1)
        np.add.at(step, self.ends[1:], -1)
        fits = np.cumsum(step)[:n] == 0
        anchor = np.empty(n, np.int64)
        for a in range(0, n, SLICE):  # in slices that stay in the cache
            z = min(a + SLICE, n)
            stop = z + SPREAD - 1
            v = self.sums[a + SEED : stop + SEED] - self.sums[a:stop]
            v *= self.back[a:stop]
            v *= SPREADER
            v &= ~PLACE
            v |= np.arange(len(v), dtype=U)
            width = 1
            while width * 2 <= SPREAD:
                v = np.minimum(v[:-width], v[width:])
                width *= 2
            v = np.minimum(v[: z - a], v[SPREAD - width : SPREAD - width + z - a])
            anchor[a:z] = (v & PLACE).astype(np.int64) + a
        turns = np.ones(n + 1, bool)  # the window differs from its predecessor in anchor or text
        turns[1:-1] = (anchor[1:] != anchor[:-1]) | ~fits[1:] | ~fits[:-1]
        self.start = np.flatnonzero(turns[:-1] & fits)
        self.last = np.flatnonzero(turns[1:] & fits)
        self.at = anchor[self.start]
        self.of = np.searchsorted(self.ends, self.start, "right") - 1

    def seed(self) -> np.ndarray:
        """The hash of the bytes at each anchor."""
        return mix((self.sums[self.at + SEED] - self.sums[self.at]) * self.back[self.at]) if len(self.at) else np.zeros(0, U)

    def whole(self) -> np.ndarray:
        """The hash of each stretch's bytes and length."""
        stop = self.last + WINDOW
        return mix((self.sums[stop] - self.sums[self.start]) * self.back[self.start] + (stop - self.start).astype(U)) if len(self.at) else np.zeros(0, U)


def _prefixes(x: Block, i: np.ndarray) -> np.ndarray:
    """The SEED bytes at the anchors as byte strings that compare like the bytes."""
    return np.ascontiguousarray(x.data[x.at[i][:, None] + np.arange(SEED)]).view(f"S{SEED}").ravel()


def splitters(asked: DataFrame, exchange: Exchange, ranges: int) -> np.ndarray:
    """Prefixes that part the stretches of these (at most SAMPLE_BLOCKS) blocks evenly."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t, held in zip(texts(b), b.column("held").to_pylist(), strict=True):
                x = Block(t)
                p = np.sort(_prefixes(x, np.flatnonzero(exchange.among(x.seed(), held))))
                yield pa.RecordBatch.from_arrays([pa.array([bytes(s).ljust(SEED, b"\0") for s in p[:: max(1, len(p) // (4 * ranges))]], pa.binary())], ["p"])

    p = np.sort(np.array(asked.mapInArrow(emit, "p binary").toArrow().column("p").to_pylist(), f"S{SEED}"))
    return np.unique(p[np.linspace(0, len(p) - 1, ranges + 1).astype(int)[1:-1]]) if len(p) else p


def stretches(asked: DataFrame, exchange: Exchange, parts: np.ndarray) -> DataFrame:
    """Candidate stretches per block and range, as columns of compressed arrays."""
    cuts = asked.sparkSession.sparkContext.broadcast(parts)  # at most one prefix per range
    names = ["range", "block", "start", "size", "lo", "hi", "body"]

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t, held in zip(texts(b), b.column("held").to_pylist(), strict=True):
                x = Block(t)
                i = np.flatnonzero(exchange.among(x.seed(), held))
                if not len(i):
                    continue
                g = x.whole()[i]
                order = np.argsort(g, kind="stable")
                i, g = i[order], g[order]
                at, doc = runs(g), x.ids[x.of[i]]
                lo, hi, i = np.minimum.reduceat(doc, at), np.maximum.reduceat(doc, at), i[at]
                to = np.searchsorted(cuts.value, _prefixes(x, i), "right")
                order = np.lexsort((i, to))
                i, lo, hi, to = i[order], lo[order], hi[order], to[order]
                size = x.last[i] + WINDOW - x.start[i]
                ends = np.cumsum(size)
                body = x.data[np.arange(ends[-1]) + np.repeat(x.start[i] - (ends - size), size)]
                edge, off = [*runs(to).tolist(), len(to)], np.append(0, ends)
                cols = (x.start[i].astype(np.uint32), size.astype(np.uint8), lo, hi)
                yield table_of([(int(to[a]), t.block, *[squash(c[a:z]) for c in cols], squash(body[off[a] : off[z]])) for a, z in zip(edge, edge[1:], strict=False)], names)

    return asked.mapInArrow(emit, "range long, block long, start binary, size binary, lo binary, hi binary, body binary")


def sorted_groups(buffer: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, group): the suffixes at ``at`` that equal another one over WINDOW bytes, in order, with their group's number."""
    wide = np.concatenate([buffer, np.zeros(8, np.uint8)]).astype(U)
    words = np.zeros(len(buffer), U)
    for j in range(8):
        words = (words << U(8)) | wide[j : j + len(buffer)]
    order = np.argsort(words[at])
    group = np.zeros(len(at), np.int64)
    for depth in [*range(0, WINDOW - 8, 8), WINDOW - 8]:
        w = words[at[order] + depth]
        if depth:
            # Only groups whose words differ are sorted again.
            differs = np.zeros(len(order), bool)
            differs[1:] = (w[1:] != w[:-1]) & (group[1:] == group[:-1])
            bad = np.zeros(int(group[-1]) + 1 if len(group) else 0, bool)
            bad[group[differs]] = True
            i = np.flatnonzero(bad[group]) if len(group) else np.zeros(0, np.int64)
            again = np.lexsort((w[i], group[i]))
            order[i], w[i] = order[i[again]], w[i[again]]
        new = np.ones(len(order), bool)
        new[1:] = (w[1:] != w[:-1]) | (group[1:] != group[:-1])
        number = np.cumsum(new) - 1
        alone = np.bincount(number)[number] < 2 if len(number) else np.zeros(0, bool)
        order, group = order[~alone], number[~alone]
    return order, group


def _same(buffer: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray) -> bool:
    """Whether all parts at a equal those at b, looked at in bounded steps."""
    for k in range(0, len(a), 20_000):
        n = size[k : k + 20_000]
        within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        if not np.array_equal(buffer[np.repeat(a[k : k + 20_000], n) + within], buffer[np.minimum(np.repeat(b[k : k + 20_000], n) + within, len(buffer) - 1)]):
            return False
    return True


def _judge(t: pa.Table) -> pa.Table:
    """For the stretches of a range: block and verdicts (VERDICT) on windows of which a smaller document exists."""
    get = lambda c, kind: [unsquash(x, kind) for x in t.column(c).to_pylist()]
    starts = get("start", np.uint32)
    n = np.array([len(s) for s in starts])
    start, size = np.concatenate(starts), np.concatenate(get("size", np.uint8)).astype(np.int64)
    lo, hi, buffer = np.concatenate(get("lo", np.int64)), np.concatenate(get("hi", np.int64)), np.concatenate(get("body", np.uint8))
    row, off = np.repeat(np.arange(len(n)), n), np.cumsum(size) - size
    # Equal stretches of different blocks are one suffix group each; their bytes are compared with the first one's.
    g = part_hashes(buffer, off, size)
    for _ in range(2):
        order = np.argsort(g, kind="stable")
        at = runs(g[order])
        one, kind = order[at], np.empty(len(g), np.int64)
        kind[order] = np.repeat(np.arange(len(at)), np.diff(np.append(at, len(g))))
        if _same(buffer, off, off[one][kind], size):
            break
        g = np.arange(len(g), dtype=U)  # two stretches have one hash: none are merged
    low = np.minimum.reduceat(lo[order], at)
    windows = size[one] - WINDOW + 1
    ends = np.cumsum(windows)
    of = np.repeat(np.arange(len(one)), windows)
    place = np.arange(ends[-1]) - (ends - windows)[of]
    order, group = sorted_groups(buffer, off[one][of] + place)
    least = low[of]
    if len(order):
        cuts = runs(group)
        least[order] = np.repeat(np.minimum.reduceat(least[order], cuts), np.diff(np.append(cuts, len(order))))
    # Runs of windows with one smallest document, per distinct stretch, then for every block that has it.
    new = np.ones(len(of), bool)
    new[1:] = (of[1:] != of[:-1]) | (least[1:] != least[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(of)) - 1
    begin = np.append(runs(of[first]), len(first))
    many = np.diff(begin)[kind]
    ends = np.cumsum(many)
    which = np.repeat(np.arange(len(kind)), many)
    run = np.arange(ends[-1]) - (ends - many)[which] + begin[kind][which]
    ok = least[first[run]] < hi[which]
    which, run = which[ok], run[ok]
    out = np.zeros(len(run), VERDICT)
    out["start"], out["from"], out["upto"], out["doc"] = start[which], place[first[run]], place[last[run]], least[first[run]]
    r = row[which]
    edge = [*runs(r).tolist(), len(r)] if len(r) else [0]
    block = t.column("block").to_numpy()
    return pa.table({"block": pa.array(block[r[edge[:-1]]], pa.int64()), "verdicts": pa.array([squash(out[a:z]) for a, z in zip(edge, edge[1:], strict=False)], pa.binary())})


VERDICT = [("start", "<u4"), ("from", "<u1"), ("upto", "<u1"), ("doc", "<i8")]
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"


def _apply(keep_bytes: bool):
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t, said in zip(texts(b), b.column("verdicts").to_pylist(), strict=True):
                x = Block(t)
                v = np.concatenate([unsquash(s, VERDICT) for s in said]) if said else np.zeros(0, VERDICT)
                step = np.zeros(len(x.data) + 1, np.int32)
                if len(v):
                    g = x.whole()
                    order = np.argsort(g, kind="stable")
                    sorted_ = g[order]
                    mine = g[np.searchsorted(x.start, v["start"])]
                    a, z = np.searchsorted(sorted_, mine, "left"), np.searchsorted(sorted_, mine, "right")
                    n = z - a
                    ends = np.cumsum(n)
                    which = np.repeat(np.arange(len(v)), n)
                    i = order[np.arange(ends[-1]) - np.repeat(ends - n, n) + a[which]]
                    ok = x.ids[x.of[i]] > v["doc"][which]
                    i, which = i[ok], which[ok]
                    np.add.at(step, x.start[i] + v["from"][which], 1)
                    np.add.at(step, x.start[i] + v["upto"][which] + WINDOW, -1)
                gone = np.cumsum(step)[:-1] > 0
                total = np.append(0, np.cumsum(gone))
                begins = gone.copy()
                begins[1:] &= ~gone[:-1]
                begins[x.ends[:-1][x.ends[:-1] < len(gone)]] = gone[x.ends[:-1][x.ends[:-1] < len(gone)]]
                spans = np.append(0, np.cumsum(begins))
                left = [x.data[p:q][~gone[p:q]].tobytes() if total[q] > total[p] else x.data[p:q].tobytes() for p, q in zip(x.ends, x.ends[1:], strict=False)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([None if k == LAST else int(k) for k in x.ids], pa.int64()), pa.array(np.diff(x.ends)), pa.array(total[x.ends[1:]] - total[x.ends[:-1]], pa.int64()), pa.array(spans[x.ends[1:]] - spans[x.ends[:-1]], pa.int64()), pa.array([hashlib.sha256(s).hexdigest() for s in left], pa.string()), pa.array(left if keep_bytes else [None] * len(left), pa.binary())],
                    ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"],
                )

    return emit


def dedup(docs: DataFrame, keep_bytes: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (the remaining bytes, if asked for)."""
    ship(docs.sparkSession)
    packed = cut(pack(docs))
    total = packed.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    exchange = Exchange(total)
    said = cut(exchange.shared(packed, lambda t: (lambda x: (x.seed(), x.ids[x.of]))(Block(t))))
    some = [r[0] for r in said.select("block").orderBy(F.xxhash64("block")).limit(SAMPLE_BLOCKS).collect()]
    here = F.col("block").isin(some)
    parts = splitters(packed.where(here).join(said.where(here), "block"), exchange, exchange.buckets)
    ranges = stretches(packed.join(said, "block"), exchange, parts)
    verdicts = ranges.groupBy("range").applyInArrow(_judge, "block long, verdicts binary").groupBy("block").agg(F.collect_list("verdicts").alias("verdicts"))
    return packed.join(verdicts, "block", "left").select("block", "ids", "ends", "size", "body", "verdicts").mapInArrow(_apply(keep_bytes), RESULT)


def op2_suffix_ranges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents"), keep_bytes=False).drop("kept")


ORACLE = """
with d as (select row_number() over () as rid, doc_id, coalesce(doc_id, 9223372036854775807) as k, hex(encode(coalesce(text, ''))) as h from documents),
win as (select rid, k, i, substr(h, 2 * i + 1, 100) as w from (select rid, k, h, unnest(range(length(h) // 2 - 49)) as i from d where length(h) >= 100)),
least as (select w, min(k) as m from win group by w),
hit as (select rid, i from win join least using (w) where m < k),
span as (select rid, min(i) as a, max(i) + 50 as z from (select rid, i, sum(o) over (partition by rid order by i) as g from (
  select rid, i, case when i - lag(i) over (partition by rid order by i) <= 50 then 0 else 1 end as o from hit)) group by rid, g),
cut as (select rid, a, z, coalesce(lag(z) over (partition by rid order by a), 0) as before from span),
kept as (select c.rid, sum(z - a)::bigint as n_removed, count(*) as n_spans, string_agg(substr(h, (2 * before + 1)::bigint, (2 * (a - before))::bigint), '' order by a) || substr(any_value(h), (2 * max(z) + 1)::bigint) as rest
  from cut c join d on c.rid = d.rid group by c.rid)
select doc_id, length(h) // 2 as n_bytes, coalesce(n_removed, 0) as n_removed, coalesce(n_spans, 0) as n_spans, sha256(unhex(coalesce(rest, h))) as kept_sha256
from d left join kept on d.rid = kept.rid
"""
