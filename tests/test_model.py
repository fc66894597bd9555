"""Segments, costs, training, streams and transfer against closed forms and worked examples."""

import random
import threading
import time

import pytest
from pyspark.sql import functions as F

from gridsubset import access, cost, descriptors, registry, segment, service, transfer
from gridsubset.bench.measures import exactness
from gridsubset.index import codec
from gridsubset.index.evaluate import evaluate
from gridsubset.query.ast import Value
from gridsubset.store import opened

P = cost.FIXED


def test_cost_arithmetic():
    assert cost.filter_value(10, 20_000, P) == pytest.approx(1090)
    assert cost.segment_value(400, 20_000, P) == pytest.approx(2202) and cost.segment_value(100, 20_000, P) == pytest.approx(702)
    assert 20_000 * (P["prepare"] + P["locate"] + P["element"]) == pytest.approx(100_200)


def _islands(pos, gap):
    out = []
    for p in pos:
        if out and p - sum(out[-1]) <= gap:
            out[-1] = (out[-1][0], p - out[-1][0] + 1)
        else:
            out.append((p, 1))
    return out


@pytest.mark.parametrize("block", [4, 8, 64])
@pytest.mark.parametrize("gap", [0, 1, 3])
def test_segments_join_over_borders(spark, block, gap):
    rng = random.Random(block + gap)
    pos = sorted(rng.sample(range(64), 30)) + list(range(64, 100))
    df = spark.createDataFrame([(p,) for p in pos], "pos long").withColumn("block_id", F.floor(F.col("pos") / block).cast("long"))
    m = segment.merged(segment.islands(df, gap), block, gap)
    assert sorted((r.start, r.len) for r in m.collect()) == _islands(pos, gap)
    assert m.agg(F.sum("hits")).first()[0] == len(pos)


def test_splits_of_a_skewed_set(spark):
    pos = [*range(14), 30, 31, 39]
    df = spark.createDataFrame([(p,) for p in pos], "pos long").withColumn("block_id", F.floor(F.col("pos") / 8).cast("long"))
    counts = df.groupBy("block_id").agg(F.count("*").alias("n_ones"))
    by = lambda d: [r[1] for r in sorted(d.groupBy("stream_id").agg(F.sum("n").alias("n")).collect())]
    assert by(segment.split_balanced(counts, 2, 8).withColumn("n", F.col("n_ones"))) == [8, 9]
    assert by(segment.split_elements(df, counts, 2).withColumn("n", F.lit(1))) == [8, 9]
    for k in (1, 3, 5):
        sizes = by(segment.split_elements(df, counts, k).withColumn("n", F.lit(1)))
        assert sum(sizes) == 17 and max(sizes) - min(sizes) <= 1
    even = segment.split_even(spark, 40, 2).collect()
    assert [(r.lo_pos, r.hi_pos) for r in even] == [(0, 19), (20, 39)]


def test_makespan_forms_agree(spark):
    rng = random.Random(7)
    for _ in range(5):
        read, send = [rng.random() for _ in range(9)], [rng.random() for _ in range(9)]
        df = spark.createDataFrame([(0, i, r, s) for i, (r, s) in enumerate(zip(read, send, strict=True))], "x int, i int, read_s double, send_s double")
        m = transfer.makespan(df, ["x"], "i").first()
        assert m.overlapped == pytest.approx(transfer.bounded_makespan(read, send, 99))
        assert m.overlapped <= m.sequential + 1e-9
        assert transfer.bounded_makespan(read, send, 1) >= transfer.bounded_makespan(read, send, 3) - 1e-9


def test_overlap_is_faster_and_errors_surface():
    slow = lambda: (time.sleep(0.02) or i for i in range(8))
    send = lambda c: time.sleep(0.02)
    t = time.time()
    assert transfer.overlapped(slow(), send) == 8
    one = time.time() - t
    t = time.time()
    transfer.sequential(slow(), send)
    assert one < time.time() - t

    def broken(c):
        raise OSError("link down")

    with pytest.raises(OSError):
        transfer.overlapped(iter(range(100)), broken)
    assert threading.active_count() < 50


def test_fit_recovers_planted_parameters(spark):
    rows = [(h, 1000, s, 3.5 * s + 0.25 * h) for h, s in [(50, 9), (80, 30), (250, 40), (290, 11), (900, 3), (950, 70)]]
    log = spark.createDataFrame(rows, "hits long, n long, segments long, seconds double")
    for r in cost.fit_direct(log).collect():
        assert r.per_segment == pytest.approx(3.5, abs=1e-6) and r.per_element == pytest.approx(0.25, abs=1e-6)
    same = spark.createDataFrame([(100 * i, 1000, 10 * i, 3.5 * 10 * i + 0.25 * 100 * i) for i in range(1, 6)] + [(150, 1000, 40, 3.5 * 40 + 0.25 * 150)], "hits long, n long, segments long, seconds double")
    for r in cost.fit_direct(same).collect():  # buckets of one mean length pool the element time
        assert r.per_segment == pytest.approx(3.5, abs=1e-6)
    f = cost.fit_filter(spark.createDataFrame([(b, e, 105.0 * b + 0.002 * e) for b, e in [(10.0, 500.0), (20.0, 100.0), (7.0, 9000.0)]], "blocks double, fs double, seconds double")).first()
    assert f.per_block == pytest.approx(105, abs=1e-6) and f.per_element == pytest.approx(0.002, abs=1e-6)


def test_online_training_stops():
    o = cost.Online(eps=0.01, rounds=3)
    assert not o.update(0, 5.0) and not o.update(0, 5.0) and not o.update(0, 5.0)
    assert o.update(0, 5.0) and len(o.versions) == 4


def test_routes_agree_and_block_choice_is_never_dearer(spark, sf):
    st = opened(spark, sf, "rows_mid", 512)
    for p in (Value("l_extendedprice", 1, 2), Value("l_extendedprice", 10_000, 40_000), Value("l_extendedprice")):
        rb = evaluate(st, p)
        direct = st.cells.where(F.col("l_extendedprice").between(max(p.lo, -1e18), min(p.hi, 1e18)))
        for how in (access.points, access.filter_all, access.filter_blocks, access.rarer_bit, lambda s, r: access.hybrid(s, r)[1], lambda s, r: access.hybrid_blocks(s, r).drop("choice"), lambda s, r: access.segments_gap(s, r, 2)):
            x = exactness(how(st, rb).select("pos", "l_extendedprice"), direct.select("pos", "l_extendedprice")).first()
            assert (x.missing, x.extra) == (0, 0)
        c = cost.block_choice(cost.block_counts(rb, segment.islands(codec.positions(rb, 512)), st.grid))
        a, b, best = c.agg(F.sum("cost_filter"), F.sum("cost_segments"), F.sum(F.least("cost_filter", "cost_segments"))).first()
        if best is not None:
            assert best <= min(a, b) + 1e-9


def test_crossover_moves_down_with_a_faster_disk_and_shorter_segments(spark, sf):
    got = {(r.platform, r.grid): r.crossover_pct or 101 for r in registry.queries()["sweep_crossover"](spark, sf).collect()}
    for g in ("rows_long", "rows_mid", "rows_short"):
        assert got["fast_disk", g] <= got["slow_disk", g]
    for p in ("fast_disk", "slow_disk"):
        assert got[p, "rows_short"] <= got[p, "rows_mid"] <= got[p, "rows_long"]


def test_more_streams_never_slow_the_model(spark):
    from gridsubset.bench.model_queries import stream_sweep

    gains: dict = {}
    for r in stream_sweep(spark, "").orderBy("link", "k").collect():
        gains.setdefault(r.link, []).append(r.gain)
    for g in gains.values():
        assert g == sorted(g)


def test_streams_are_written_in_order(spark, sf, tmp_path):
    st = opened(spark, sf, "rows_mid", 512)
    cuts = [(r.stream_id, r.lo_pos, r.hi_pos) for r in segment.split_even(spark, st.grid.size, 3).collect()]
    out = transfer.run(st.cells, cuts, str(tmp_path / "out"))
    assert out.count() == st.grid.size and out.select("stream_id").distinct().count() == 3


def test_service_backends_and_background_store(spark, sf, tmp_path):
    st = opened(spark, sf, "series")
    whole, sub = service.sql(st, "SELECT pos, value FROM series WHERE value < 5", "whole"), service.sql(st, "SELECT pos, value FROM series WHERE value < 5")
    assert whole.count() == st.grid.size and sub.count() < whole.count()
    with pytest.raises(KeyError):
        service.backend("none")
    made = service.store(st.grid, str(tmp_path / "copy"), wait=False).result(timeout=120)
    assert made.cells.count() == st.grid.size
    parts = {r.part for r in descriptors.describe(made).select("part").distinct().collect()}
    assert parts == {"physical", "layout", "distribution"}
    assert sum(len(c[1]) for c in access.chunks(sub, 16)) == sub.count()


def test_plans_have_no_single_task_over_cells(spark, sf):
    st = opened(spark, sf, "rows_mid", 512)
    rb = evaluate(st, Value("l_extendedprice", 10_000, 12_000))
    for df in (rb, access.filter_blocks(st, rb), segment.merged(segment.islands(codec.positions(rb, 512)), 512)):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert "Cartesian" not in plan
    few = access.segments(st, segment.islands(codec.positions(evaluate(st, Value("l_extendedprice", 1_000, 1_100)), 512)))
    plan = few._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "pos" in plan
