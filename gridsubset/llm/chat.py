"""Chat formatting: logged snapshots of growing conversations collapse to the longest ones.

A logger that stores a conversation after each turn leaves many rows groups that are prefixes of a
longer one. Each turn gets a position-salted 128-bit hash; the running XOR of these over a
conversation is the hash of its prefix, so one window yields all prefix hashes. A conversation
whose whole hash is among the proper prefix hashes of any other is dropped by an anti join on
(length, hash); both sides are distinct keys first, so a prefix shared by a third of all
conversations costs one row per map task.

Defined cases: rows without ``conv_id`` belong to no conversation and are left out; a null role
reads as ``unknown`` and a null text as empty; repeated equal rows count once; rows of one turn
are ordered by role, then text, null turns first; of equal conversations the smallest id stays and
``n_copies`` counts them; an empty table gives no rows; other columns are ignored. A conversation
is rendered into one string, so one conversation must fit in a row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from gridsubset.tables import table

OPEN, MIDDLE, CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"


def prefix_hashes(turns: DataFrame) -> DataFrame:
    """One row per distinct turn: conv_id, depth (from 1), length, h1, h2, role, text."""
    rows = turns.where(F.col("conv_id").isNotNull()).select(
        "conv_id", "turn", F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    )
    by = W.partitionBy("conv_id").orderBy(F.asc_nulls_first("turn"), "role", "text")
    # Equal rows stand next to each other in this order, so they are dropped inside the same sort.
    fresh = F.lag(F.struct("turn", "role", "text")).over(by)
    rows = rows.withColumn("again", fresh.isNotNull() & F.struct("turn", "role", "text").eqNullSafe(fresh)).where(~F.col("again")).drop("again")
    rows = rows.withColumn("depth", F.row_number().over(by))
    upto = by.rowsBetween(W.unboundedPreceding, W.currentRow)
    own = [F.xxhash64(F.lit(salt), "depth", F.length("role"), "role", "text") for salt in (11, 7919)]
    return rows.select(
        "conv_id", "depth", "role", "text", F.count("*").over(W.partitionBy("conv_id")).alias("length"),
        F.bit_xor(own[0]).over(upto).alias("h1"), F.bit_xor(own[1]).over(upto).alias("h2"),
    )


def collapse(turns: DataFrame) -> DataFrame:
    """Maximal conversations, rendered: conv_id, n_turns, n_copies, rendered."""
    rows = prefix_hashes(turns)
    key = ["depth", "h1", "h2"]
    whole = rows.where("depth = length").groupBy(*key).agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("n_copies"))
    inner = rows.where("depth < length").select(*key).distinct()
    kept = whole.join(inner, key, "left_anti").select("conv_id", "n_copies")
    turn = F.concat(F.lit(OPEN), F.col("role"), F.lit(MIDDLE), F.col("text"), F.lit(CLOSE))
    shown = rows.join(kept, "conv_id").groupBy("conv_id", "n_copies").agg(F.sort_array(F.collect_list(F.struct("depth", turn.alias("said")))).alias("said"))
    return shown.select("conv_id", F.size("said").cast("long").alias("n_turns"), "n_copies", F.array_join("said.said", "").alias("rendered"))


def op1_chat_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return collapse(table(spark, sf_dir, "conversations"))


ORACLE = """
with t as (
  select distinct conv_id, turn, coalesce(role, 'unknown') as role, coalesce(text, '') as text
  from conversations where conv_id is not null),
r as (
  select *, row_number() over (partition by conv_id order by turn nulls first, role, text) as depth,
         count(*) over (partition by conv_id) as length from t),
p as (
  select conv_id, depth, length,
         string_agg('<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10), '')
           over (partition by conv_id order by depth rows between unbounded preceding and current row) as said
  from r),
whole as (select said, min(conv_id) as conv_id, count(*) as n_copies, max(length) as n_turns from p where depth = length group by said)
select conv_id, n_turns, n_copies, said as rendered
from whole where said not in (select said from p where depth < length)
"""
