"""Secret scans with linking of the parts of multipart credentials.

Base spans are found per kind by leftmost non-overlapping matches. Weak parts (identifiers,
bare high-entropy strings, endpoints) say nothing alone: they are reported only where a part of a
complementary role lies within ``GAP`` code points in the same text. Roles: ``id`` (access,
ident), ``secret`` (assign, hex, bare) and ``place`` (endpoint). The link is an interval semi join:
parts are keyed by text and by ``GAP``-wide cells, each weak part looks into its own cells and the
neighbouring ones. Keys are (doc_id, text hash), so no key holds more than the parts of one text.

Defined cases: null text reads as empty; repeated rows each get a row; null doc_id is a value like
any other; an empty table gives no rows; columns besides doc_id and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.tables import bounded, cut, table

#: The base patterns in the order in which kinds are listed, with the test of a match.
ASSIGN = r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{32,}"
#: Weak parts.
IDENT = r"""([cC][lL][iI][eE][nN][tT]|[aA][cC][cC][oO][uU][nN][tT]|[uU][sS][eE][rR]|[kK][eE][yY])_?([iI][dD]|[nN][aA][mM][eE])["']?\x20*[:=]\x20*["']?([A-Za-z0-9_.@-]{4,})"""
BARE = r"[A-Za-z0-9+/_=-]{28,}"
ENDPOINT = r"""https?://[A-Za-z0-9._:/?=-]{4,}"""
KINDS = ("assign", "access", "hex", "ident", "bare", "endpoint")
ROLE = {"assign": "secret", "hex": "secret", "bare": "secret", "access": "id", "ident": "id", "endpoint": "place"}
BASE, GAP = KINDS[:3], 200


def matches(text: Column, pattern: str) -> Column:
    """array<struct<from, upto, said>> of leftmost non-overlapping matches, in code points, end exclusive."""
    said, gaps = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    pairs = F.arrays_zip(F.transform(F.slice(gaps, 1, F.size(said)), lambda x: F.length(x)).alias("gap"), said.alias("said"))
    none = F.array().cast("array<struct<from:int,upto:int,said:string>>")

    def add(done, x):
        start = F.coalesce(F.get(done, F.size(done) - 1)["upto"], F.lit(0)) + x["gap"]
        return F.concat(done, F.array(F.struct(start.alias("from"), (start + F.length(x["said"])).alias("upto"), x["said"].alias("said"))))

    return F.when(text.rlike(pattern), F.aggregate(pairs, none, add)).otherwise(none)


def found(docs: DataFrame) -> DataFrame:
    """doc_id, h (text hash) and parts: array<struct<from, kind, upto, name>> of all kinds, base and weak."""
    text = F.coalesce("text", F.lit(""))
    mixed = lambda x: x.rlike("[0-9]") & x.rlike("[A-Za-z]")
    good = {
        "assign": (ASSIGN, lambda x: F.length(F.regexp_extract(x["said"], ASSIGN, 2)) >= 8),
        "access": (ACCESS, lambda x: F.length(x["said"]) >= 16),
        "hex": (HEX, None), "ident": (IDENT, None), "endpoint": (ENDPOINT, None),
        "bare": (BARE, lambda x: mixed(x["said"])),
    }
    df = docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("h"))
    df = df.select("doc_id", "h", *[(m if good[k][1] is None else F.filter(m, good[k][1])).alias(k) for k in KINDS for m in [matches(F.col("text"), good[k][0])]])
    of_kind = lambda n, k: lambda x: F.struct(x["from"].alias("from"), F.lit(n).alias("kind"), x["upto"].alias("upto"), F.lit(k).alias("name"))
    each = [F.transform(k, of_kind(n, k)) for n, k in enumerate(KINDS)]
    return df.select("doc_id", "h", F.sort_array(F.concat(*each)).alias("parts"))


def linked(rows: DataFrame) -> DataFrame:
    """doc_id, h, extra: the weak parts that have a complementary part within GAP."""
    some = rows.where(F.exists("parts", lambda x: x["kind"] >= len(BASE)) & (F.size("parts") > 1)).select(F.struct("doc_id", "h").alias("of"), "parts").dropDuplicates(["of"])
    some = some.select("of", F.explode("parts").alias("p"))
    role = F.create_map(*[F.lit(v) for kv in ROLE.items() for v in kv])
    weak = some.where(F.col("p.kind") >= len(BASE)).select("of", "p", role[F.col("p.name")].alias("role"), F.explode(F.sequence(F.floor((F.col("p.from") - GAP) / GAP), F.floor((F.col("p.upto") + GAP) / GAP))).alias("cell"))
    near = some.select(F.col("of").alias("of2"), F.col("p").alias("q"), role[F.col("p.name")].alias("role2"), F.explode(F.sequence(F.floor(F.col("p.from") / GAP), F.floor(F.col("p.upto") / GAP))).alias("cell2"))
    close = (F.col("q.from") - F.col("p.upto") <= GAP) & (F.col("p.from") - F.col("q.upto") <= GAP)
    hit = weak.join(near, (F.col("of").eqNullSafe(F.col("of2"))) & (F.col("cell") == F.col("cell2")) & (F.col("role") != F.col("role2")) & close, "left_semi")
    return hit.groupBy("of").agg(F.collect_set("p").alias("extra"))


def _said(parts: Column) -> Column:
    return F.array_join(F.transform(parts, lambda x: F.concat_ws(":", x["name"], x["from"].cast("string"), x["upto"].cast("string"))), ",")


def scan(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, base and all: array<struct<from, kind, upto, name>> in order."""
    rows = cut(found(docs))  # spans only: the texts are matched once
    j = rows.join(bounded(linked(rows)), F.struct(F.col("doc_id"), F.col("h")).eqNullSafe(F.col("of")), "left")
    base = F.filter("parts", lambda x: x["kind"] < len(BASE))
    every = F.when(F.col("extra").isNull(), base).otherwise(F.sort_array(F.concat(base, F.col("extra"))))
    return j.select("doc_id", "h", base.alias("base"), every.alias("every"))


def op8_linked_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = scan(table(spark, sf_dir, "documents"))
    count = lambda k: F.size(F.filter("base", lambda x: x["name"] == k)).cast("long").alias(f"n_{k}")
    return s.select("doc_id", *[count(k) for k in BASE], F.sha2(_said(F.col("base")), 256).alias("base_sha256"), _said(F.col("every")).alias("spans"))


def redact(docs: DataFrame, mask: str = "[SECRET]") -> DataFrame:
    """The documents, their columns in place, with every reported span replaced; overlapping spans merge."""
    spans = scan(docs).where(F.size("every") > 0).select(F.struct("doc_id", "h").alias("__of"), F.transform("every", lambda x: F.struct(x["from"].alias("a"), x["upto"].alias("b"))).alias("__spans")).dropDuplicates(["__of"])
    spans = bounded(spans)
    j = docs.withColumn("__h", F.xxhash64(F.coalesce("text", F.lit("")))).join(spans, F.struct("doc_id", "__h").eqNullSafe(F.col("__of")), "left")
    first = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def put(done, x):
        new = x["a"] >= done["at"]
        before = F.when(new, F.concat(F.substring("text", done["at"] + 1, F.greatest(x["a"] - done["at"], F.lit(0))), F.lit(mask))).otherwise("")
        return F.struct(F.greatest(done["at"], x["b"]).alias("at"), F.concat(done["out"], before).alias("out"))

    clean = F.aggregate("__spans", first, put, lambda d: F.concat(d["out"], F.substring("text", d["at"] + 1, F.length("text"))))
    return j.select(*[(F.when(F.col("__spans").isNull(), F.col("text")).otherwise(clean).alias(c) if c == "text" else F.col(f"`{c}`")) for c in docs.columns])


def _sql(kind: str, pattern: str, test: str = "true") -> str:
    p = pattern.replace("'", "''")
    return f"""select rid, {KINDS.index(kind)} as kind, '{kind}' as name, a, a + length(said) as b from (
      select rid, said, sum(length(gap)) over o + coalesce(sum(length(said)) over (partition by rid order by i rows between unbounded preceding and 1 preceding), 0) as a
      from (select rid, unnest(regexp_extract_all(text, '{p}')) as said, unnest(regexp_split_to_array(text, '{p}')[:len(regexp_extract_all(text, '{p}'))]) as gap,
                   generate_subscripts(regexp_extract_all(text, '{p}'), 1) as i from t)
      window o as (partition by rid order by i)) where {test}"""


_ROLES = "case {x} " + " ".join(f"when '{k}' then '{v}'" for k, v in ROLE.items()) + " end"
ORACLE = f"""
with t as (select row_number() over () as rid, doc_id, coalesce(text, '') as text from documents),
p as ({_sql("assign", ASSIGN, "length(regexp_extract(said, '" + ASSIGN.replace("'", "''") + "', 2)) >= 8")} union all {_sql("access", ACCESS, "length(said) >= 16")} union all {_sql("hex", HEX)}
  union all {_sql("ident", IDENT)} union all {_sql("bare", BARE, "regexp_matches(said, '[0-9]') and regexp_matches(said, '[A-Za-z]')")} union all {_sql("endpoint", ENDPOINT)}),
k as (select * from p where kind < {len(BASE)} or exists (select 1 from p q where q.rid = p.rid and {_ROLES.format(x="q.name")} <> {_ROLES.format(x="p.name")} and q.a - p.b <= {GAP} and p.a - q.b <= {GAP})),
s as (select rid, count(*) filter (name = 'assign') as n_assign, count(*) filter (name = 'access') as n_access, count(*) filter (name = 'hex') as n_hex,
   string_agg(name || ':' || a || ':' || b, ',' order by a, kind) filter (kind < {len(BASE)}) as base, string_agg(name || ':' || a || ':' || b, ',' order by a, kind, b) as spans from k group by rid)
select doc_id, coalesce(n_assign, 0)::bigint as n_assign, coalesce(n_access, 0)::bigint as n_access, coalesce(n_hex, 0)::bigint as n_hex, sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans
from t left join s on t.rid = s.rid
"""
