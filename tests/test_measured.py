"""Narrowed evaluation, cuts, exact quantiles, requests in one pass, deliveries and the measured runs on small grids."""

import random

import pytest
from pyspark.sql import functions as F

from gridsubset import access, transfer
from gridsubset import segment as sg
from gridsubset.bench import large, timed
from gridsubset.index.batch import Request, evaluate_all
from gridsubset.index.codec import positions
from gridsubset.index.evaluate import evaluate
from gridsubset.model.address import ranked_values
from gridsubset.query.ast import And, Dim, Not, Or, Value
from gridsubset.sources.stream_sink import received
from gridsubset.store import opened


@pytest.fixture(scope="module")
def st(spark, sf):
    return opened(spark, sf, "rows_mid", 64)


TREES = [
    Value("l_extendedprice", 20_000.5, 30_000.5), And((Dim("row", 700, 2900), Value("l_extendedprice", 1500.5, 70_000.5), Value("l_quantity", 3, 20))),
    Or((And((Value("l_extendedprice", hi=9_000.5), Dim("row", 0, 99))), Value("l_quantity", 49, 50))), And((Not(Value("l_extendedprice", 5_000.5, 80_000.5)), Dim("row", 64, 5000))),
    And((Value("l_extendedprice", 1e9), Dim("row", 1, 2))), And((Value("l_extendedprice", 20_000.5), Dim("row", 10**7, 10**8))),
]


@pytest.mark.parametrize("tree", TREES)
def test_narrowing_changes_no_result(st, tree):
    rows = lambda df: sorted(tuple(r) for r in positions(df, 64).collect())
    assert rows(evaluate(st, tree, narrow_from=1)) == rows(evaluate(st, tree, narrow_from=10**9))


def test_segments_of_slabs_equal_a_scan(st):
    rb = evaluate(st, Value("l_extendedprice", 20_000, 50_000))
    got, want = access.segments(st, access.segments_of(st, rb)), access.scan_filter(st, "l_extendedprice between 20000 and 50000")
    assert got.columns == want.columns and got.exceptAll(want).count() == want.exceptAll(got).count() == 0 < want.count()
    nothing = evaluate(st, Value("l_extendedprice", 1e9))
    assert access.segments(st, access.segments_of(st, nothing)).count() == 0 and access.hybrid(st, nothing)[1].count() == 0


@pytest.mark.parametrize("k", [1, 2, 5, 7])
def test_cuts_equal_numbering_every_hit(st, k):
    rb = access.held(evaluate(st, Value("l_extendedprice", 20_000, 50_000)))
    cuts = sg.element_cuts(rb, k, 64, st.grid.size)
    assert cuts[0][1] == 0 and cuts[-1][2] == st.grid.size - 1 and all(a[2] + 1 == b[1] for a, b in zip(cuts, cuts[1:], strict=False))
    numbered = {r.stream_id: (r.lo, r.hi) for r in sg.split_elements(positions(rb, 64), sg.counted(rb), k).groupBy("stream_id").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi")).collect()}
    assert all(lo <= numbered[i][0] and numbered[i][1] <= hi for i, lo, hi in cuts)


def test_more_streams_than_hits(st):
    rb = access.held(evaluate(st, And((Dim("row", 70, 72), Value("l_extendedprice", 0, 1e9)))))
    cuts = sg.element_cuts(rb, 5, 64, st.grid.size)
    pos = sorted(r.pos for r in positions(rb, 64).collect())
    assert sorted(sum(lo <= p <= hi for p in pos) for _, lo, hi in cuts) == [0, 0, 1, 1, 1]


@pytest.mark.parametrize("overlap", [True, False])
def test_a_delivery_sends_every_cell_once(spark, st, tmp_path, overlap):
    rb = evaluate(st, Value("l_extendedprice", 20_000, 50_000))
    dest = transfer.deliver(st, rb, 3, str(tmp_path / "d"), 2, overlap, params=large_params())
    got = received(spark, dest, 2, ["pos", *st.grid.variables])
    want = access.scan_filter(st, "l_extendedprice between 20000 and 50000")
    assert got.select(*want.columns[:1]).count() == want.count() and got.drop("stream_id", "part").exceptAll(want.drop("block_id")).count() == 0
    sizes = [r["count"] for r in got.groupBy("stream_id", "part").count().collect()]
    assert len(sizes) == 6 and max(sizes) - min(sizes) <= 1


def large_params():
    """Unit times at which some blocks are filtered and others cut out."""
    return {"prepare": 1.0, "locate": 1.0, "load_block": 10.0, "element": 0.1, "filter": 0.1, "segmenting": 0.0}


def test_requests_in_one_pass_equal_one_by_one(st):
    rng = random.Random(3)
    asked = [Request(i, lo := rng.randrange(st.grid.size), min(st.grid.size - 1, lo + rng.randrange(3000)), (("l_extendedprice", 1000.5 * rng.randrange(20), 1000.5 * rng.randrange(20, 90)), *([("l_quantity", 3.0, 40.0)] if i % 2 else []))) for i in range(8)]
    got = {(r.query_id, r.pos) for r in evaluate_all(st, asked).select("query_id", "block_id", F.explode(F.sequence(F.lit(0), F.lit(63))).alias("bit"), "bm").where(F.expr("getbit(cast(conv(hex(substring(bm, bit div 8 + 1, 1)), 16, 10) as int), bit % 8) = 1")).select("query_id", (F.col("block_id") * 64 + F.col("bit")).alias("pos")).collect()}
    want = {(r.query_id, row.pos) for r in asked for row in positions(evaluate(st, timed.tree(st, r)), 64).collect()}
    assert got == want and want


def test_ranked_values_are_exact(spark):
    rng = random.Random(4)
    values = [float(rng.choice([1, 2, 2, 3, 50, rng.randrange(10**6)])) for _ in range(997)]
    df = spark.createDataFrame([(v,) for v in [*values, None, float("nan")]], "v double")
    got = ranked_values(df, "v", list(range(0, 101, 4)), 100)
    ordered = sorted(values)
    assert got == [ordered[max(-(-p * len(values) // 100) - 1, 0)] for p in range(0, 101, 4)]
    assert ranked_values(df.where("v is null"), "v", [1], 2) == []


def test_measured_runs(spark, sf, tmp_path):
    st = large.stored(spark, 200_000)
    assert st.grid.blocks == 7 and st.cells.count() == 200_000
    params = large.fitted(st, (5.0, 60.0))
    took = large.route_seconds(st, params, (10.0,), 1)["10.0"]
    assert took["choice"] in ("segments", "filter") and all(v > 0 for k, v in took.items() if k != "choice")
    assert [p for p, _ in large.index_seconds(large.noisy_index(spark, 100_000), "value", (1, 2), 1)] == [1, 2]
    log = timed.timed_log(spark, sf)
    assert {r.method for r in log.select("method").distinct().collect()} == {*timed.ROUTES, "whole"} and log.where("read_s <= 0").count() == 0
    by = {r.query_id: r.hits for r in log.where("method = 'segments'").collect()}
    assert len(by) == 6 * timed.PER_CLASS and timed.timed_choice(spark, sf).first().queries == 6
