"""The trained classifiers' mathematics by brute force: risks, gradients, pairwise terms, and what labels are used for."""

import math
import random
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

from gridsubset.llm import factor_machine as fm
from gridsubset.llm import labelled, toxicity
from gridsubset.llm.labelled import Sparse


def _negative(zp, zu, prior):
    called = lambda z: math.log1p(math.exp(z))
    return sum(map(called, zu)) / len(zu) - prior * sum(map(called, zp)) / len(zp)


@pytest.mark.parametrize("zp,sign", [([-2.0, 0.5, 1.0], 1), ([6.0, 9.0, 8.0], -1)])
def test_risk_and_gradient(zp, sign):
    """The estimate is the unlabelled risk less the prior times the positives' risk; its slopes are finite differences."""
    zu, prior = [-1.0, 0.3, 0.1, -3.0], 0.4
    score = lambda z: 1 / (1 + np.exp(-np.array(z)))
    negative, g = toxicity.risk(score(zp), score(zu), prior)
    assert abs(negative - _negative(zp, zu, prior)) < 1e-6 and (negative >= 0) == (sign > 0)

    def whole(p, u):
        n = _negative(p, u, prior)
        return prior * sum(math.log1p(math.exp(-z)) for z in p) / len(p) + n if sign > 0 else -n

    for i in range(len(zp) + len(zu)):
        z = np.array(zp + zu)
        up, down = z.copy(), z.copy()
        up[i] += 1e-5
        down[i] -= 1e-5
        slope = (whole(up[: len(zp)], up[len(zp) :]) - whole(down[: len(zp)], down[len(zp) :])) / 2e-5
        assert abs(slope - g[i]) < 1e-6


def test_cut_is_the_best_implied_f1():
    rng = np.random.default_rng(2)
    toxic, other, prior = rng.normal(2, 1, 40), np.concatenate([rng.normal(2, 1, 60), rng.normal(-2, 1, 240)]), 0.2
    f1 = lambda t: 2 * prior * (toxic > t).mean() / (prior + (other > t).mean())
    at = toxicity.implied_cut(toxic, other, prior)
    assert f1(at) >= max(f1(t) for t in np.linspace(-6, 6, 2000)) - 1e-9


def _docs(spark, n):
    rng = random.Random(1)
    return spark.createDataFrame([(i, " ".join(f"w{rng.randrange(500)}" for _ in range(20)) + (" vile nasty rotten foul" if i % 5 == 0 else "")) for i in range(n)], "doc_id long, text string")


def test_unlabelled_rows_are_chosen_without_labels(spark, monkeypatch):
    """The unlabelled set is all documents by hash, toxic ones too, and the same whichever rows are labelled 0."""
    docs, sets = _docs(spark, 300), []

    def kept(docs, chosen, features):
        sets.append({r.doc_id for r in chosen.where("y = 0").collect()})
        return labelled.sample(docs, chosen, features)

    monkeypatch.setattr(toxicity, "sample", kept)
    monkeypatch.setattr(toxicity, "MOST_UNLABELLED", 120)
    label = lambda zero: spark.createDataFrame([(i, 1) for i in range(0, 300, 10)] + [(i, 0) for i in range(300) if i % 5 and i % 2 == zero], "doc_id long, toxic int")
    for zero in (0, 1):
        toxicity.train(docs, label(zero))
    assert sets[0] == sets[1] and len(sets[0]) == 120 and any(i % 5 == 0 for i in sets[0])
    got = {r.doc_id: r.score for r in toxicity.score(docs, label(0)).collect()}
    above = [got[i] > got[j] for i in range(0, 300, 5) for j in range(300) if j % 5]
    assert sum(above) > 0.98 * len(above)


def test_sample_is_bounded_in_bytes(spark, monkeypatch):
    monkeypatch.setattr(labelled, "MOST_BYTES", 2000)
    docs = _docs(spark, 200)
    x, y = labelled.sample(docs, docs.selectExpr("doc_id", "1 as y"), toxicity.features)
    assert 0 < 4 * len(x.cols) <= 2000 and len(x) == len(y) < 200


def test_sample_has_each_rows_features_whatever_the_partitions(spark):
    """Also of rows without words and of rows that share an id; features are numbers of 32 bits."""
    docs = _docs(spark, 60).unionAll(spark.createDataFrame([(7, ""), (7, "one more text"), (70, None)], "doc_id long, text string"))
    x, y = labelled.sample(docs, docs.selectExpr("doc_id", "cast(doc_id % 2 as int) as y").distinct(), toxicity.features)
    texts = sorted((r.doc_id, r.text) for r in docs.fillna("").collect())
    own = [(i, sorted(toxicity.features(pa.array([t])).cols.tolist())) for i, t in texts]
    got = [(i, x.cols[a:z].tolist()) for (i, _), a, z in zip(own, x.start[:-1], x.start[1:], strict=True)]
    assert sorted(got) == sorted(own) and y.tolist() == [i % 2 for i, _ in own] and x.cols.dtype == np.uint32
    z, _ = labelled.sample(docs.repartition(7), docs.selectExpr("doc_id", "cast(doc_id % 2 as int) as y").distinct(), toxicity.features)
    assert (x.cols == z.cols).all() and (x.start == z.start).all()
    none = labelled.sample(docs.limit(0), docs.selectExpr("doc_id", "1 as y"), toxicity.features)
    assert len(none[0]) == len(none[1]) == 0


def test_driver_memory_of_training_is_bounded_by_batches(spark, monkeypatch):
    """Besides the features, the driver holds a batch of rows and the weights, never all rows' features widened."""
    n, each = 16_000, 200
    cols = np.random.default_rng(4).integers(0, toxicity.BUCKETS, n * each).astype(np.uint32)
    y = (np.arange(n) % 10 == 0).astype(int)
    monkeypatch.setattr(toxicity, "sample", lambda *_: (Sparse(cols, np.arange(n + 1) * each), y))
    monkeypatch.setattr(toxicity, "STEPS", 3)
    monkeypatch.setattr(toxicity, "EPOCHS", 0)
    docs = _docs(spark, 50)
    tracemalloc.start()
    toxicity.train(docs, docs.selectExpr("doc_id", "cast(doc_id % 2 as int) as toxic"))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 3 * cols.nbytes


def _machine(seed=5):
    rng = np.random.default_rng(seed)
    pool = np.concatenate([rng.choice(fm.WORD_BUCKETS, 30, replace=False), fm.WORD_BUCKETS + np.arange(10)])
    rows = [np.sort(rng.choice(pool, rng.integers(2, 14), replace=False)) for _ in range(6)]
    x = Sparse(np.concatenate(rows), np.concatenate([[0], np.cumsum([len(r) for r in rows])]))
    return x, rows, rng.normal(0, 0.5, fm.SIZE), rng.normal(0, 0.5, (fm.SIZE, fm.RANK)), rng.integers(0, 2, 6)


def test_pairwise_terms_equal_all_pairs():
    x, rows, w, v, _ = _machine()
    z, _, _ = fm.predict(w, v, 0.3, *x.rows(np.arange(6)), 6)
    for r, got in zip(rows, z, strict=True):
        n = (r < fm.WORD_BUCKETS).sum()
        value = np.where(r < fm.WORD_BUCKETS, 1 / math.sqrt(max(n, 1)), 1.0)
        want = 0.3 + (w[r] * value).sum() + sum(v[r[i]] @ v[r[j]] * value[i] * value[j] for i in range(len(r)) for j in range(i))
        assert abs(want - got) < 1e-9


def test_machine_gradient_is_finite_differences():
    x, _, w, v, y = _machine()
    cols, row = x.rows(np.arange(6))

    def loss(b=0.1):
        z = fm.predict(w, v, b, cols, row, 6)[0]
        return (np.log1p(np.exp(z)) - y * z).mean()

    used, gw, gv, gb = fm.gradients(w, v, 0.1, cols, row, y)
    assert abs((loss(0.1 + 1e-5) - loss(0.1 - 1e-5)) / 2e-5 - gb) < 1e-6
    for k in range(0, len(used), 3):
        for table, at, slope in ((w, used[k], gw[k]), (v, (used[k], 2), gv[k, 2])):
            held = table[at]
            table[at] = held + 1e-5
            up = loss()
            table[at] = held - 1e-5
            down = loss()
            table[at] = held
            assert abs((up - down) / 2e-5 - slope) < 1e-6
