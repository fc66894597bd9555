"""Quality rules with thresholds that follow each language and source.

Every document gets four measures, each a share in millionths. They and the sizes that they are shares of are
summarised per (language, source) by quantile sketches: counters of values whose leading ``BITS`` binary
digits are kept, so that every quantile is right to one part in ``2 ** (BITS - 1)``. Sketches merge by addition;
partial ones combine before the shuffle and finer groups roll up into coarser ones without another pass, and none holds
more than ``2 ** BITS * 64`` counters, whatever the data.

A document is rejected when a measure lies above its group's fence: the quantile at the measure's ``level``, plus
``REACH`` times its distance from the median, plus what ``slack`` occurrences are in a text of the group's median size.
No fence has a fixed value or floor. A group of fewer than ``LEAST`` documents uses the sketch of its language, and this one that of the whole corpus.

Defined cases: null text reads as empty (rejected by the base rule); null language or source is a
group of its own; repeated rows each get a row; an empty table gives no rows; columns besides
doc_id, text, lang and source are ignored. Repeated word triples are found by 64-bit hashes.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.llm.words import words
from gridsubset.tables import cut, table

UNIT, BITS, REACH, LEAST = 1_000_000, 7, 3, 100


class Measure(NamedTuple):
    """``count`` as a share of ``size``; ``level`` (thousandths) is the quantile up to which values count as the group's habit."""

    count: str
    size: str
    level: int
    slack: int


#: Symbols mark whole junk texts, which may be a tenth of a group, so the habit is read further down than for the others.
MEASURES = {
    "symbols": Measure("n_symbols", "word_chars", 800, 3), "dup_lines": Measure("n_dup_lines", "n_lines", 950, 1),
    "repeats": Measure("n_repeat_words", "n_words", 950, 3), "capitals": Measure("n_capitals", "word_chars", 950, 3),
}
SIZES = tuple(sorted({m.size for m in MEASURES.values()}))
LEVELS = {name: m.level for name, m in MEASURES.items()} | dict.fromkeys(SIZES, 500)
MOST_GROUPS = 100_000
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def base_measures(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_capitals."""
    t = F.coalesce("text", F.lit(""))
    lines = F.filter(F.split(t, "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    count_of = lambda chars: F.length(t) - F.length(F.translate(t, chars, ""))
    step = docs.select(
        "doc_id", "lang", "source", words(t).alias("w"), lines.alias("lines"),
        (F.length(t) - count_of(SPACES)).cast("long").alias("word_chars"),
        count_of(SYMBOLS).cast("long").alias("n_symbols"), count_of(CAPITALS).cast("long").alias("n_capitals"),
    )
    same = ["doc_id", "lang", "source", "word_chars", "n_symbols", "n_capitals"]
    triples = F.transform(F.slice("w", 1, F.greatest(F.size("w") - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get("w", i + 1), F.get("w", i + 2)))
    step = step.select(
        *same, F.size("w").cast("long").alias("n_words"), F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), triples.alias("g"),
    )
    same += ["n_words", "n_lines", "n_dup_lines"]
    # Most texts repeat no triple; only the others are sorted.
    paired = F.when(F.size(F.array_distinct("g")) < F.size("g"), F.sort_array(F.transform("g", lambda x, i: F.struct(x.alias("g"), i.alias("i")))))
    step = step.select(*same, paired.alias("s"))
    twice = F.transform("s", lambda x, i: F.when((F.get("s", i - 1)["g"] == x["g"]) | (F.get("s", i + 1)["g"] == x["g"]), x["i"]))
    step = step.select(*same, F.sort_array(F.array_compact(twice)).alias("at"))
    fresh = F.transform("at", lambda x, i: F.least(F.lit(3), F.coalesce(F.get("at", i + 1) - x, F.lit(3))))
    return step.select(*same, F.coalesce(F.aggregate(fresh, F.lit(0).cast("long"), lambda a, x: a + x), F.lit(0)).cast("long").alias("n_repeat_words"))


def measured(base: DataFrame) -> DataFrame:
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    share = lambda m: F.floor(F.col(m.count) * UNIT / F.greatest(F.col(m.size), F.lit(1))).cast("long")
    return base.withColumns({"base_failed": failed} | {name: share(m) for name, m in MEASURES.items()})


def bin_of(value: str) -> Column:
    """The largest value that shares its size and leading ``BITS`` binary digits with a whole number from 0 on."""
    return F.expr(f"{value} | (shiftleft(1L, greatest(length(bin({value})) - {BITS}, 0)) - 1)")


def sketch(rows: DataFrame) -> DataFrame:
    """Counters of documents that pass the base rule: lang, source, measure, bin, n. Merges by addition."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("measure"), bin_of(c).alias("bin")) for c in LEVELS])).alias("x")
    return rows.where("not base_failed").select("lang", "source", pairs).groupBy("lang", "source", "x.measure", "x.bin").agg(F.count("*").alias("n"))


def fences(counters: DataFrame, by: list[str]) -> DataFrame:
    """by, then one fence column per measure and the number of documents, from rolled-up counters."""
    rolled = counters.groupBy(*by, "measure", "bin").agg(F.sum("n").alias("n"))
    group = W.partitionBy(*by, "measure")
    ranked = rolled.withColumns({"upto": F.sum("n").over(group.orderBy("bin")), "total": F.sum("n").over(group)})
    level = F.create_map(*[F.lit(v) for kv in LEVELS.items() for v in kv])[F.col("measure")]
    at = lambda q: F.min(F.when(F.col("upto") * 1000 >= F.col("total") * q, F.col("bin")))
    per = ranked.groupBy(*by, "measure").agg(at(level).alias("high"), at(500).alias("mid"), F.max("total").alias("total"))
    of = lambda c, name: F.max(F.when(F.col("measure") == name, F.col(c)))
    slack = lambda m: F.floor(F.lit(m.slack * UNIT) / F.greatest(of("mid", m.size), F.lit(1)))
    wide = [(of("high", name) + REACH * (of("high", name) - of("mid", name)) + slack(m)).cast("long").alias(f"f_{name}") for name, m in MEASURES.items()]
    return per.groupBy(*by).agg(*wide, F.max("total").alias("total"))


def thresholds(counters: DataFrame) -> DataFrame:
    """lang, source and the fences that hold there."""
    f = [f"f_{m}" for m in MEASURES]
    rename = lambda df, p: df.select(*[F.col(c).alias(f"{p}_{c}") for c in df.columns])
    fine, mid, top = fences(counters, ["lang", "source"]), rename(fences(counters, ["lang"]), "l"), rename(fences(counters.withColumn("all", F.lit(1)), ["all"]), "a")
    j = fine.join(mid, F.col("lang").eqNullSafe(F.col("l_lang"))).join(top, F.col("a_all") == 1)
    pick = lambda c: F.when(F.col("total") >= LEAST, F.col(c)).when(F.col("l_total") >= LEAST, F.col(f"l_{c}")).otherwise(F.col(f"a_{c}")).alias(c)
    return j.select("lang", "source", *[pick(c) for c in f])


def judge(docs: DataFrame) -> DataFrame:
    """The measures of every document, base_failed and kept."""
    rows = cut(measured(base_measures(docs)))
    held = cut(thresholds(sketch(rows)))
    small = held.count() <= MOST_GROUPS  # one row per language and source; beyond this the join is left to skew handling
    held = held.select(F.struct("lang", "source").alias("own"), *[c for c in held.columns if c[:2] == "f_"])
    right = F.broadcast(held) if small else held
    j = rows.join(right, F.struct("lang", "source").eqNullSafe(F.col("own")), "left")
    over = F.lit(False)
    for m in MEASURES:
        over = over | F.coalesce(F.col(m) > F.col(f"f_{m}"), F.lit(False))
    return j.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & ~over).alias("kept"))


def op3_adaptive_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"))


_PAIRS = " union all ".join(f"select lang, source, '{c}' as measure, {c} | ((1::bigint << greatest(length(bin({c})) - {BITS}, 0)) - 1) as bin from m where not base_failed" for c in LEVELS)
_LEVEL = "case measure " + " ".join(f"when '{c}' then {v}" for c, v in LEVELS.items()) + " end"
_OF = lambda c, name: f"max(case when measure = '{name}' then {c} end)"
_WIDE = " union all ".join(
    f"select {{by}}, '{n}' as measure, {_OF('high', n)} + {REACH} * ({_OF('high', n)} - {_OF('mid', n)}) + {m.slack * UNIT} // greatest({_OF('mid', m.size)}, 1) as fence, max(total) as total from p group by {{by}}"
    for n, m in MEASURES.items()
)


def _level(by: str) -> str:
    over = f"over (partition by {by}, measure order by bin)"
    return f"""(with p as (
      select {by}, measure, min(case when upto * 1000 >= total * {_LEVEL} then bin end) as high, min(case when upto * 2 >= total then bin end) as mid, max(total) as total
      from (select {by}, measure, bin, sum(n) {over} as upto, sum(n) over (partition by {by}, measure) as total
            from (select {by}, measure, bin, count(*) as n from pairs group by {by}, measure, bin)) group by {by}, measure) {_WIDE.format(by=by)})"""


_SHARES = ", ".join(f"{m.count} * {UNIT} // greatest({m.size}, 1) as {n}" for n, m in MEASURES.items())
ORACLE = rf"""
with t as (select row_number() over () as rid, doc_id, lang, source, coalesce(text, '') as text from documents),
w as (select rid, unnest(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) as word, generate_subscripts(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), 1) as i from t),
g as (select rid, i, word || ' ' || lead(word, 1) over o || ' ' || lead(word, 2) over o as g from w window o as (partition by rid order by i)),
d as (select rid, i from (select rid, i, count(*) over (partition by rid, g) as c from g where g is not null) where c > 1),
cover as (select rid, count(distinct i) as n from (select rid, i from d union all select rid, i + 1 from d union all select rid, i + 2 from d) group by rid),
b as (select t.rid, doc_id, lang, source,
   len(regexp_extract_all(text, '[^\x20\x09-\x0D]+'))::bigint as n_words,
   length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars,
   (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
   (length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')))::bigint as n_capitals,
   len(list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))::bigint as n_lines,
   len(list_distinct(list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))))::bigint as n_fresh,
   coalesce(cover.n, 0)::bigint as n_repeat_words from t left join cover on t.rid = cover.rid),
m as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed, {_SHARES} from (select *, n_lines - n_fresh as n_dup_lines from b)),
pairs as (select *, 1 as whole from ({_PAIRS})),
f as {_level("lang, source")},
l as {_level("lang")},
a as {_level("whole")},
th as (select f.lang, f.source, f.measure, case when f.total >= {LEAST} then f.fence when l.total >= {LEAST} then l.fence else a.fence end as fence
       from f join l on f.lang is not distinct from l.lang and f.measure = l.measure join a on a.measure = f.measure),
x as (select rid, bool_or(v > fence) as out from (select rid, lang, source, unnest([{", ".join(f"'{m}'" for m in MEASURES)}]) as measure, unnest([{", ".join(MEASURES)}]) as v from m) q
      join th on q.lang is not distinct from th.lang and q.source is not distinct from th.source and q.measure = th.measure group by rid)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and not coalesce(x.out, false) as kept
from m left join x on m.rid = x.rid
"""
