"""Invariants of bins, bitmaps, levels, encodings and predicates."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridsubset.index import build, codec
from gridsubset.index.binning import Bins, explicit
from gridsubset.index.evaluate import evaluate, vectors
from gridsubset.model.grid import Axis, Grid, addressed
from gridsubset.query.ast import And, Dim, Not, Nothing, Or, Value, merged, positive, terms
from gridsubset.query.parser import Malformed, parse_request, parse_where
from gridsubset.store import store


@given(st.sets(st.integers(0, 32767), max_size=300), st.integers(0, 32767), st.integers(0, 3000))
@settings(max_examples=60, deadline=None)
def test_encodings_give_the_bits_back(at, start, length):
    bits = np.array(sorted(at | set(range(start, min(start + length, 32768)))), np.int64)
    b = codec.from_bits(bits)
    kind, made = codec.encode(b)
    assert codec.decode(kind, made) == b
    assert codec.decode_words(codec.encode_words(b)) == b
    assert codec.bits(b).tolist() == bits.tolist()
    s, n = codec.runs_of(b)
    assert n.sum() == len(bits) and (s[1:] > (s + n)[:-1]).all()
    assert len(made) <= len(b)


@given(st.lists(st.floats(-50, 50).map(lambda x: round(x, 1)), min_size=1, max_size=40), st.floats(-60, 60), st.floats(-60, 60), st.booleans(), st.booleans())
@settings(max_examples=150, deadline=None)
def test_whole_bins_lie_inside_and_hits_only_in_probed_bins(values, lo, hi, lo_in, hi_in):
    bins = explicit([-50, -10, -3.5, 0, 0.5, 7, 50])
    whole, part = bins.probe(lo, hi, lo_in, hi_in)
    for v in values:
        hit = (lo < v or lo_in and lo == v) and (v < hi or hi_in and v == hi)
        b = bins.place(v)
        assert not (b in whole and not hit)
        assert not (hit and b not in whole and b not in part)


def test_two_levels_cover_the_same_bins():
    for count in (5, 8, 19, 32):
        for a in range(count):
            for z in range(a, count):
                got = [b for level, g in vectors(list(range(a, z + 1)), count) for b in (range(g * 8, min(g * 8 + 8, count)) if level else [g])]
                assert sorted(got) == list(range(a, z + 1))


def _grid(spark, values, block=16, axes=None):
    cells = spark.createDataFrame([(i, v) for i, v in enumerate(values)], "pos long, v double")
    return Grid("g", addressed(cells, block), axes or (Axis("i", len(values)),), ("v",), {}, block)


EDGE = [1.0, None, math.nan, 2.0, 2.0, 0.0, -0.0, 5.0, 9.0, 10.0, 3.0, None, 7.5] * 4 + [1.0]


@pytest.fixture(scope="module")
def stored(spark, tmp_path_factory):
    return store(_grid(spark, EDGE), {"v": explicit([0, 2, 5, 10])}, str(tmp_path_factory.mktemp("g")))


def _hits(stored, node):
    return sorted(r.pos for r in codec.positions(evaluate(stored, node), 16).collect())


@pytest.mark.parametrize("lo,hi,lo_in,hi_in", [(2, 5, True, False), (2, 5, False, True), (0, 10, True, True), (-5, 99, True, True), (3, 3, True, True), (3, 3, True, False), (8, 1, True, True), (10, 10, True, True), (-math.inf, 0, True, True), (9, math.inf, False, True)])
def test_exact_at_bin_edges_nulls_and_nan(stored, lo, hi, lo_in, hi_in):
    hit = lambda v: v is not None and not math.isnan(v) and (lo < v or lo_in and lo == v) and (v < hi or hi_in and v == hi)
    assert _hits(stored, Value("v", lo, hi, lo_in, hi_in)) == [i for i, v in enumerate(EDGE) if hit(v)]


def test_not_leaves_nulls_out(stored):
    assert _hits(stored, Not(Value("v", 2, 5))) == [i for i, v in enumerate(EDGE) if v is not None and not math.isnan(v) and not 2 <= v <= 5]
    assert _hits(stored, Not(Or((Value("v", 2, 5), Dim("i", 0, 20))))) == [i for i, v in enumerate(EDGE) if v is not None and not math.isnan(v) and not 2 <= v <= 5 and i > 20]
    assert _hits(stored, Nothing()) == []


def test_bins_are_disjoint_and_cover_all_values(spark, stored):
    low = stored.index.where("level = 0")
    assert low.agg(F.sum("n_ones")).first()[0] == len(EDGE)
    union = low.groupBy("block_id").agg(F.bitmap_or_agg("bm").alias("bm")).agg(F.sum(F.bitmap_count("bm"))).first()[0]
    assert union == len(EDGE)
    up = build.range_level(low, stored.bins["v"], 1).groupBy("bin_id").agg(F.sum("n_ones").alias("n")).orderBy("bin_id").collect()
    assert [r.n for r in up] == sorted(r.n for r in up)


def test_block_lengths_give_the_same_hits(spark, tmp_path):
    for block in (7, 16, 1024):
        s = store(_grid(spark, EDGE, block), {"v": explicit([0, 2, 5, 10])}, str(tmp_path / str(block)))
        got = sorted(r.pos for r in codec.positions(evaluate(s, Value("v", 1, 6), parallelism=2), block).collect())
        assert got == [i for i, v in enumerate(EDGE) if v is not None and 1 <= v <= 6]


def test_normal_form():
    g = Grid("g", None, (Axis("x", 10), Axis("y", 4)), ("v", "w"))
    a = merged(And((Value("v", 1, 5), Value("v", 3, 9, False), Dim("x", 2, 8), Dim("x", 5, 9))))
    assert a == And((Value("v", 3, 5, False, True), Dim("x", 5, 8)))
    assert merged(And((Value("v", 1, 2), Value("v", 3, 4)))) == Nothing()
    assert positive(Not(Dim("x", 3, 9)), g) == Or((Dim("x", 0, 2),))
    assert len(terms(And((Or((Value("v", hi=1), Value("v", lo=9))), Or((Value("w", hi=1), Value("w", lo=9))))))) == 4
    assert terms(And(tuple(Or((Dim("x", i, i), Dim("y", 0, 0))) for i in range(8)))) is None


def test_parser_and_requests(stored):
    g = stored.grid
    assert parse_where("v >= 2 AND NOT (i BETWEEN 3 AND 5 OR v IN (1, 9))", g) == And((Value("v", 2.0, math.inf), Not(Or((Dim("i", 3, 5), Or((Value("v", 1.0, 1.0), Value("v", 9.0, 9.0))))))))
    assert parse_where("i > 2.5 and i < 4", g) == And((Dim("i", 3, len(EDGE) - 1), Dim("i", 0, 3)))
    for bad in ("u > 1", "v >", "v > 1 and", "(v > 1", "v > 'x'", "v > 1 v"):
        with pytest.raises(Malformed):
            parse_where(bad, g)
    r = parse_request("grid://h:1/a/b?sql=SELECT+v+FROM+g+WHERE+v%3E1&dest=/o")
    assert (r.kind, r.path, r.sql, r.dest) == ("retrieve", "/a/b", "SELECT v FROM g WHERE v>1", "/o")
    assert parse_request("grid://h/a").kind == "describe"
    with pytest.raises(Malformed):
        parse_request("grid://h/a?kind=drop")


def test_distinct_bins_and_empty_grid(spark):
    b = Bins((1.0, 2.0, 4.0), True)
    assert b.probe(1.5, 4.0) == ([1, 2], []) and b.probe(1.5, 4.0, True, False) == ([1], [])
    assert build.low_level(_grid(spark, [None] * 3), "v", explicit([0, 1])).select("bin_id").distinct().collect()[0][0] == -1
