"""Benchmark decontamination by spaced seeds.

Texts are read as words of lower-cased (A-Z) text without ASCII punctuation. Fixed masks read only the
positions marked 1, so a hash of what they read survives substitutions at the positions they skip.
Every placement of every mask in the benchmark is joined with every placement in the documents;
a hit fixes the document, the item and the shift between them. Each distinct shift is verified once over all
words that the two texts share at it: the stretch of at least ``LEAST`` words (or the whole of a shorter item) with
the most agreeing words, each disagreeing one counted ``SHARE`` / (100 - ``SHARE``) times against them, must agree in ``SHARE`` per cent.

Tolerance: the masks of an item of ``SPAN`` words or more hit any ``SPAN`` words in a row of which at most
three were replaced; those of an item of ``MIDDLE`` to ``SPAN`` - 1 words hit it with any two replaced (tests try every
placement). An item under ``MIDDLE`` words has one mask that reads all of its words, as three quarters of so few prove nothing.

The benchmark side is broadcast only while its seed count is at most ``MOST_SEEDS``; otherwise the
join shuffles by hash, where a frequent passage costs one row per hit and no pairs of documents.

Defined cases: null text reads as empty and matches nothing; items without words are ignored. A document is a distinct
(doc_id, text), an item a distinct (item_id, text): rows that repeat both count once, rows that share only an id are
compared each for itself, and null ids are ids like any other. An empty table on either side gives no
contaminated rows; columns besides doc_id, text and item_id, text are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.llm.words import ascii_lower, words
from gridsubset.tables import bounded, cut, table

#: Masks of items of SPAN words or more and of MIDDLE to SPAN - 1 words, 1 where a word is read.
LONG_MASKS = ("111011", "110100011", "10010111", "11000100011")
MIDDLE_MASKS = ("11011", "1100011", "10100101")
MIDDLE = 8
SPAN, SHARE, LEAST = 12, 75, 10
MOST_SEEDS = 200_000


def tokens(text: Column) -> Column:
    """Words of the lower-cased text, ASCII punctuation read as space."""
    return words(F.regexp_replace(ascii_lower(F.coalesce(text, F.lit(""))), r"[\x21-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]+", " "))


def _seeds(w: str, i: Column, masks: tuple[str, ...]) -> list[Column]:
    """A hash per mask of the words it reads from place i on (0-based); null where it does not fit."""
    return [F.when(i + len(m) <= F.size(w), F.xxhash64(F.lit(m), *[F.get(w, i + j) for j, c in enumerate(m) if c == "1"])) for m in masks]


def seeds(rows: DataFrame, masks: tuple[str, ...], key: str, hashes: str = "w") -> DataFrame:
    """key, hashes, at, seed: every placement of every mask over the array column."""
    least = min(map(len, masks))
    placed = rows.where(F.size(hashes) >= least).select(key, hashes, F.explode(F.sequence(F.lit(0), F.size(hashes) - least)).alias("at"))
    return placed.select(key, hashes, "at", F.explode(F.array(*_seeds(hashes, F.col("at"), masks))).alias("seed")).where("seed is not null")


def keyed(row_id: str, name: str) -> Column:
    """What identifies a text among others: its id and a hash of it, as rows may share an id."""
    return F.struct(F.col(row_id).alias("id"), F.xxhash64("text").alias("body")).alias(name)


def masks_of(n: int) -> tuple[str, ...]:
    """The masks of an item of ``n`` words."""
    return LONG_MASKS if n >= SPAN else MIDDLE_MASKS if n >= MIDDLE else ("1" * n,)


def overlaps(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc, item, shift, at2, n_same, n_compared: the verified stretch of each shift."""
    hashed = F.transform(tokens(F.col("text")), lambda x: F.xxhash64(x))
    d = docs.select(keyed("doc_id", "doc"), hashed.alias("w"))
    b = cut(items.select(keyed("item_id", "item"), hashed.alias("v")).where(F.size("v") > 0).distinct())
    kind = F.when(F.size("v") >= SPAN, SPAN).when(F.size("v") >= MIDDLE, MIDDLE).otherwise(F.size("v"))
    kinds = sorted(r.kind for r in b.select(kind.alias("kind")).distinct().collect()) or [SPAN]  # at most MIDDLE + 1 kinds
    s = reduce(DataFrame.unionByName, [seeds(b.where(kind == k), masks_of(k), "item", "v") for k in kinds])
    s = cut(s.select("item", F.size("v").alias("n"), F.col("at").alias("at2"), "seed"))
    masks = tuple(m for k in kinds for m in masks_of(k))
    shift = (F.col("at") - F.col("at2")).alias("shift")
    if s.count() <= MOST_SEEDS:
        # The words that a document shares with the item leave the scan with the hit, so no other word is shuffled.
        hits = seeds(d, masks, "doc").join(F.broadcast(s), "seed").select("doc", "item", shift, "n", "w")
    else:
        keys = seeds(d, masks, "doc").select("doc", "at", "seed").join(s, "seed").select("doc", "item", shift, "n").distinct()
        hits = keys.join(d.distinct(), "doc")
    near = F.slice("w", F.greatest("shift", F.lit(0)) + 1, F.col("n") - F.greatest(-F.col("shift"), F.lit(0)))
    return verified(hits.select("doc", "item", "shift", near.alias("near")).distinct(), b)


def contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc_id, item_id, shift, n_same, n_compared: the best verified overlap of each document and item."""
    rank = F.struct("n_same", -F.col("n_compared"), -F.col("shift"), -F.col("at2"))
    x = F.max_by(F.struct("shift", "n_same", "n_compared"), rank).alias("x")
    one = overlaps(docs, items).groupBy("doc", "item").agg(x)
    return one.select(F.col("doc.id").alias("doc_id"), F.col("item.id").alias("item_id"), *[F.col(f"x.{c}").cast("long").alias(c) for c in ("shift", "n_same", "n_compared")])


def verified(hits: DataFrame, b: DataFrame) -> DataFrame:
    """The best-agreeing stretch of each shift, where it agrees in enough words."""
    begin = F.greatest(-F.col("shift"), F.lit(0))
    gain = F.zip_with("near", F.slice("v", begin + 1, F.size("near")), lambda x, y: F.when(x == y, 100 - SHARE).otherwise(-SHARE))
    seen = hits.join(b, "item").select("doc", "item", "shift", begin.alias("begin"), gain.alias("gain"), F.least(F.lit(LEAST), F.size("v")).alias("least"))
    names = ("upto", "sum", "before", "low", "low_at", "score", "n", "at")
    zero = F.struct(*[F.lit(v).alias(c) for c, v in zip(names, (0, 0, 0, 2**31 - 1, 0, -1, 0, 0), strict=True)])

    def grown(a: Column, x: Column) -> Column:
        """One word more: ``low`` is the least sum before any stretch that is long enough by now, from ``low_at`` on."""
        upto, total = a["upto"] + 1, a["sum"] + x
        start = upto - F.col("least")
        before = a["before"] + F.when(start > 0, F.get("gain", start - 1)).otherwise(0)
        lower = (start >= 0) & (before < a["low"])
        low, low_at = F.when(lower, before).otherwise(a["low"]), F.when(lower, start).otherwise(a["low_at"])
        score, n = total - low, upto - low_at
        better = (start >= 0) & ((score > a["score"]) | ((score == a["score"]) & (n > a["n"])))
        held = [F.when(better, x).otherwise(a[c]).alias(c) for c, x in (("score", score), ("n", n), ("at", low_at))]
        return F.struct(upto.alias("upto"), total.alias("sum"), before.alias("before"), low.alias("low"), low_at.alias("low_at"), *held)

    out = seen.select("doc", "item", "shift", "begin", F.aggregate("gain", zero, grown).alias("x")).where("x.score >= 0")
    same = ((F.col("x.score") + SHARE * F.col("x.n")) / 100).cast("int")
    return out.select("doc", "item", "shift", (F.col("begin") + F.col("x.at")).alias("at2"), same.alias("n_same"), F.col("x.n").alias("n_compared"))


def op10_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def clean(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The documents without any verified overlap, their columns unchanged; of rows that share a doc_id only those go whose text overlaps."""
    own, spare = [F.col(f"`{c}`") for c in docs.columns], "_" + "".join(docs.columns)
    return docs.select(*own, keyed("doc_id", spare)).join(bounded(overlaps(docs, items).select(F.col("doc").alias(spare)).distinct()), spare, "left_anti").select(*own)


_PUNCT = r"[\x21-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]+"
_TOK = rf"regexp_extract_all(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{_PUNCT}', ' ', 'g'), '[^\x20\x09-\x0D]+')"
_SIZES = (SPAN, MIDDLE, *range(1, MIDDLE))


def _placed(rows: str, w: str, masks: tuple[str, ...], where: str = "true") -> str:
    """SQL: r, pos, x for every placement of the masks over the words ``w`` of ``rows``; x is the words read, not a hash of them."""
    read = lambda m: f"'{m} ' || " + " || ' ' || ".join(f"{w}[pos + {j + 1}]" for j, c in enumerate(m) if c == "1")
    return " union all ".join(f"select r, pos, {read(m)} as x from (select r, {w}, unnest(range(len({w}) - {len(m) - 1})) as pos from {rows} where len({w}) >= {len(m)} and {where})" for m in masks)


_ITEM_SEEDS = " union all ".join(_placed("b", "v", masks_of(k), f"len(v) >= {k}" if k == SPAN else f"len(v) between {k} and {SPAN - 1}" if k == MIDDLE else f"len(v) = {k}") for k in _SIZES)
_DOC_SEEDS = _placed("d", "w", tuple(m for k in _SIZES for m in masks_of(k)))
#: Every shift with a hit is verified by trying all its stretches.
ORACLE = rf"""
with d as materialized (select row_number() over () as r, doc_id, {_TOK} as w from (select distinct doc_id, text from documents)),
b as materialized (select row_number() over () as r, item_id, {_TOK} as v from (select distinct item_id, text from benchmark)),
bs as materialized ({_ITEM_SEEDS}),
ds as ({_DOC_SEEDS}),
hits as materialized (select distinct ds.r as dr, bs.r as br, ds.pos - bs.pos as shift from ds join bs on ds.x = bs.x),
word as (select dr, br, shift, i, case when v[i + 1] = w[i + shift + 1] then {100 - SHARE} else -{SHARE} end as gain
  from (select hits.*, v, w, unnest(range(greatest(0, -shift), least(len(v), len(w) - shift))) as i from hits join d on d.r = dr join b on b.r = br)),
upto as materialized (select dr, br, shift, i, sum(gain) over (partition by dr, br, shift order by i) as s, gain from word),
tried as (select e.dr, e.br, e.shift, a.i as at2, e.i as last, e.i - a.i + 1 as n, e.s - a.s + a.gain as score from upto a join upto e on a.dr = e.dr and a.br = e.br and a.shift = e.shift and a.i <= e.i),
good as (select tried.*, (score + {SHARE} * n) // 100 as n_same from tried join b on b.r = br where score >= 0 and n >= least({LEAST}, len(v))),
one as (select * from (select *, row_number() over (partition by dr, br, shift order by score desc, n desc, last) as k from good) where k = 1),
top as (select * from (select *, row_number() over (partition by dr, br order by n_same desc, n, shift, at2) as j from one) where j = 1)
select doc_id, item_id, shift::bigint as shift, n_same::bigint as n_same, n::bigint as n_compared from top join d on d.r = dr join b on b.r = br
"""
