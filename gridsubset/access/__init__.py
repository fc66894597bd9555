"""Reading the cells of a result: by points, by segments, by filtering blocks, by filtering all, or by the cheaper way per query or block."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsubset import cost
from gridsubset.index.codec import positions, run_rows, test_bit
from gridsubset.index.dims import any_of
from gridsubset.model.grid import bit
from gridsubset.segment import islands
from gridsubset.tables import cut

#: A result of at most so many blocks (4 KiB each) is broadcast.
MOST_BROADCAST = 2000
MOST_PUSHED = 64
#: So many positions (16 bytes each) are broadcast at most.
MOST_POINTS = 500_000


@dataclass(frozen=True)
class Extent:
    """What is known of a result before cells are read."""

    lo: int
    hi: int
    blocks: int
    hits: int


def held(df: DataFrame) -> DataFrame:
    """Result bits or segments, computed once: all that a route asks of them reads what was written."""
    if not getattr(df, "_held", False):
        df = cut(df)
        df._held = True
    return df


def extent(rb: DataFrame) -> Extent:
    r = rb.agg(F.min("block_id"), F.max("block_id"), F.count("*"), F.coalesce(F.sum("n_ones"), F.lit(0))).first()
    return Extent(0 if r[0] is None else r[0], -1 if r[1] is None else r[1], r[2], r[3])


def points(st, rb: DataFrame) -> DataFrame:
    """One read per hit: cells of the result's block range, met with the positions; few positions are broadcast."""
    rb = held(rb)
    e, at = extent(rb), positions(rb, st.grid.block_len)
    return st.near(e.lo, e.hi).join(F.broadcast(at) if e.hits <= MOST_POINTS else at, ["block_id", "pos"], "left_semi")


def segments_of(st, rb: DataFrame) -> DataFrame:
    """block_id, start, len of the runs of a result inside blocks, found in the bitmaps without a row per hit."""
    return run_rows(rb, st.grid.block_len)


def segments(st, segs: DataFrame, known: Extent | None = None) -> DataFrame:
    """One read per segment (block_id, start, len): slabs are cut out of the blocks at their offsets; ``known`` bounds the blocks, where it is.

    Grids with gaps have no offsets: few ranges are pushed to the files, many are joined per block.
    """
    s = held(segs.select("block_id", "start", "len"))
    if st.slabs is None:
        return _segments_of_gaps(st, s)
    if known is None:
        lo, hi, n = s.agg(F.min("block_id"), F.max("block_id"), F.count_distinct("block_id")).first()
        known = Extent(0, -1, 0, 0) if lo is None else Extent(lo, hi, n, 0)
    per = s.groupBy("block_id").agg(F.collect_list(F.struct("start", "len")).alias("segs"))  # at most half a block's cells
    j = st.slabs_near(known.lo, known.hi).join(F.broadcast(per) if known.blocks <= MOST_BROADCAST else per, "block_id")
    first = F.col("block_id") * st.grid.block_len
    cut_out = F.flatten(F.transform("segs", lambda x: F.slice("cells", (x["start"] - first + 1).cast("int"), x["len"].cast("int"))))
    names = [c for c in st.cells.columns if c != "block_id"]
    out = j.select("block_id", F.explode(cut_out).alias("x")).select("block_id", *[F.col(f"x.{c}").alias(c) for c in names])
    return out.select(*st.cells.columns)


def _segments_of_gaps(st, s: DataFrame) -> DataFrame:
    few = s.limit(MOST_PUSHED + 1).collect()
    if len(few) <= MOST_PUSHED:
        found = [(r.block_id, r.start, r.start + r.len - 1) for r in few]
        return st.near(min((b for b, _, _ in found), default=0), max((b for b, _, _ in found), default=-1)).where(ranges(found))
    lo, hi = s.agg(F.min("block_id"), F.max("block_id")).first()
    return st.near(lo, hi).join(s, "block_id").where((F.col("pos") >= F.col("start")) & (F.col("pos") < F.col("start") + F.col("len"))).drop("start", "len")


def ranges(found: list[tuple[int, int, int]]) -> Column:
    """Pushable: the blocks, and position ranges."""
    if not found:
        return F.lit(False)
    return F.col("block_id").isin(sorted({b for b, _, _ in found})) & any_of([F.col("pos").between(lo, hi) for _, lo, hi in found])


def segments_gap(st, rb: DataFrame, gap: int) -> DataFrame:
    """Segments that bridge ``gap`` misses; what is read too much is filtered by the bits."""
    rb = held(rb)
    return _tested(st, segments(st, islands(positions(rb, st.grid.block_len), gap)), rb)


def _tested(st, cells: DataFrame, rb: DataFrame) -> DataFrame:
    j = cells.join(rb.select("block_id", "bm"), "block_id")
    return j.where(test_bit(F.col("bm"), bit(st.grid.block_len))).drop("bm")


def filter_all(st, rb: DataFrame) -> DataFrame:
    """All cells are read, then filtered by the bits; a result of few blocks is broadcast."""
    rb = held(rb)
    return _tested(st, st.cells, F.broadcast(rb) if extent(rb).blocks <= MOST_BROADCAST else rb)


def filter_blocks(st, rb: DataFrame, known: Extent | None = None) -> DataFrame:
    """Block after block: the cells of the result's block range and the bits meet by block."""
    rb = held(rb)
    e = known or extent(rb)
    return _tested(st, st.near(e.lo, e.hi), F.broadcast(rb) if e.blocks <= MOST_BROADCAST else rb.hint("shuffle_hash"))


def rarer_bit(st, rb: DataFrame) -> DataFrame:
    """Keeps hits or drops misses, whichever are fewer: a semi or an anti join over the touched blocks."""
    rb = held(rb)
    e, at = extent(rb), positions(rb, st.grid.block_len)
    cells = st.near(e.lo, e.hi)
    if 2 * e.hits <= e.blocks * st.grid.block_len:
        return cells.join(F.broadcast(at) if e.hits <= MOST_POINTS else at, ["block_id", "pos"], "left_semi")
    misses = rb.select("block_id", "bm", F.explode(F.sequence(F.lit(0), F.lit(st.grid.block_len - 1))).alias("bit")).where(~test_bit(F.col("bm"), F.col("bit").cast("long")))
    misses = misses.select("block_id", (F.col("block_id") * st.grid.block_len + F.col("bit")).alias("pos"))
    return cells.join(rb.select("block_id"), "block_id", "left_semi").join(misses, ["block_id", "pos"], "left_anti")


def scan_filter(st, condition: Column | str) -> DataFrame:
    """No index: a filtered scan."""
    return st.cells.where(condition)


def hybrid(st, rb: DataFrame, params: dict = cost.FIXED) -> tuple[str, DataFrame]:
    """(choice, cells): segments or filtering for the whole query, by the model; the driver reads one row of counts."""
    rb = held(rb)
    segs = held(segments_of(st, rb))
    c = cost.query_counts(rb, segs, st.grid.block_len).join(rb.agg(F.min("block_id").alias("lo"), F.max("block_id").alias("hi"))).first()
    e = Extent(0, -1, 0, 0) if c.lo is None else Extent(c.lo, c.hi, c.blocks, c.hits)
    choice = "filter" if cost.filter_value(c.blocks, c.fs, params) < cost.segment_value(c.segments, c.hits, params) else "segments"
    return choice, filter_blocks(st, rb, e) if choice == "filter" else segments(st, segs, e)


def hybrid_blocks(st, rb: DataFrame, params: dict = cost.FIXED) -> DataFrame:
    """The cheaper way block by block; blocks without hits are not read. Adds column choice."""
    rb = held(rb)
    segs = held(segments_of(st, rb))
    e, chosen = extent(rb), held(cost.block_choice(cost.block_counts(rb, segs, st.grid), params))
    by = lambda c: chosen.where(F.col("choice") == c).select("block_id")
    direct = segments(st, segs.join(by("segments"), "block_id", "left_semi"), e)
    own = rb.join(by("filter"), "block_id", "left_semi")
    filtered = _tested(st, st.near(e.lo, e.hi), F.broadcast(own) if e.blocks <= MOST_BROADCAST else own)
    return direct.withColumn("choice", F.lit("segments")).unionByName(filtered.withColumn("choice", F.lit("filter")))


def batched_segments(segs: DataFrame, j: int) -> DataFrame:
    """block_id, batch, slabs: lists of at most j segments that one call reads."""
    b = segs.withColumn("batch", F.floor((F.col("seg_id") - 1) / j))
    return b.groupBy("block_id", "batch").agg(F.sort_array(F.collect_list(F.struct("start", "len"))).alias("slabs"))


def chunks(df: DataFrame, rows: int = 8192):
    """Arrow batches of a result, partition by partition, the next one fetched while one is used."""
    cols = df.columns
    held = []
    for row in df.toLocalIterator(prefetchPartitions=True):
        held.append(tuple(row))
        if len(held) == rows:
            yield cols, held
            held = []
    if held:
        yield cols, held
