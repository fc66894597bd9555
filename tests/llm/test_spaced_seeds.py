"""Spaced seeds: what the masks guarantee, and passages that fixed windows lose."""

import random
from itertools import combinations

import pytest

from gridsubset.llm import spaced_seeds as s


def _words(rng, n):
    return [f"q{rng.randrange(10**6)}" for _ in range(n)]


def _found(spark, docs, items):
    df = lambda rows, key: spark.createDataFrame([(i, " ".join(w)) for i, w in rows], f"{key} long, text string")
    return {(r.doc_id, r.item_id): r for r in s.contaminated(df(docs, "doc_id"), df(items, "item_id")).collect()}


@pytest.mark.parametrize("most", [s.MOST_SEEDS, 0])
def test_verbatim_excerpts_are_found_wherever_they_lie(spark, monkeypatch, most):
    monkeypatch.setattr(s, "MOST_SEEDS", most)
    rng = random.Random(8)
    item, docs, want = _words(rng, 59), [], {}
    for n in (12, 15, 19, 23, 24, 26):
        for at in (0, 11, 13, 23, 59 - n):
            docs.append((len(docs), _words(rng, 50) + item[at : at + n] + _words(rng, 50)))
            want[len(docs) - 1] = (50 - at, n, n)
    docs.append((1000, _words(rng, 50) + item[20:27] + _words(rng, 50)))
    got = _found(spark, docs, [(0, item)])
    assert {i: (r["shift"], r.n_same, r.n_compared) for (i, _), r in got.items()} == want


def test_stretch_equals_brute_force(spark):
    rng = random.Random(9)
    item, docs, want = _words(rng, 40), [], {}
    for i in range(60):
        w = [x if rng.random() < 0.7 else "other" for x in item]
        docs.append((i, w))
        same = [a == b for a, b in zip(w, item, strict=True)]
        each = [(sum(25 if x else -75 for x in same[a:b]), b - a) for a in range(40) for b in range(a + 10, 41)]
        score, n = max(each)
        if score >= 0:
            want[i] = ((score + 75 * n) // 100, n)
    got = {i: (r.n_same, r.n_compared) for (i, _), r in _found(spark, docs, [(0, item)]).items()}
    assert got and got.items() <= want.items()


@pytest.mark.parametrize("masks,size,replaced", [(s.LONG_MASKS, s.SPAN, 3), *[(s.MIDDLE_MASKS, n, 2) for n in range(s.MIDDLE, s.SPAN)]])
def test_masks_hit_every_placement_of_substitutions(masks, size, replaced):
    read = [{at + j for j, c in enumerate(m) if c == "1"} for m in masks for at in range(size - len(m) + 1)]
    assert all(any(not r & set(gone) for r in read) for gone in combinations(range(size), replaced))


def test_regular_and_random_substitutions_are_found(spark):
    rng = random.Random(10)
    items = [(n, _words(rng, n)) for n in (8, 9, 11, 20, 40, 59)]
    docs, want = [], set()

    def put(n, w, least):
        same = sum(a == b for a, b in zip(w, dict(items)[n], strict=True))
        docs.append((len(docs), _words(rng, 30) + w + _words(rng, 30)))
        if 100 * same >= least * n:
            want.add((len(docs) - 1, n))

    for n, item in items[3:]:
        for every in (4, 5, 6):
            for phase in range(every):
                put(n, [x if i % every != phase else "other" for i, x in enumerate(item)], 0)
    for n, item in items[:3]:
        for gone in combinations(range(n), 2):
            put(n, [x if i not in gone else "other" for i, x in enumerate(item)], 0)
    for _ in range(200):
        put(20, [x if rng.random() > 0.15 else "other" for x in items[3][1]], 75)
    assert _found(spark, docs, items).keys() >= want


def test_copies_of_a_long_item_equal_brute_force_over_all_shifts(spark):
    """Copies of 12 to 40 words from every place, with none to five words replaced, against trying every shift and every mask."""
    rng = random.Random(12)
    item, docs, reads = _words(rng, 40), [], [[j for j, c in enumerate(m) if c == "1"] for m in s.LONG_MASKS]
    for n in range(12, 41, 2):
        for at in range(0, 41 - n, 3):
            w = item[at : at + n]
            for i in rng.sample(range(n), rng.randrange(6)):
                w[i] = "other"
            docs.append((len(docs), _words(rng, rng.randrange(20)) + w + _words(rng, rng.randrange(20))))
    want, easy = {}, set()
    for i, w in docs:
        best = None
        for shift in range(-len(item), len(w)):
            lo, hi = max(0, -shift), min(len(item), len(w) - shift)
            same = [w[k + shift] == item[k] for k in range(lo, hi)]
            if not any(all(same[a + j] for j in r) for r in reads for a in range(len(same) - max(r))):
                continue
            each = [(sum(25 if x else -75 for x in same[a:b]), b - a) for a in range(len(same)) for b in range(a + 10, len(same) + 1)]
            if each and max(each)[0] >= 0:
                score, n = max(each)
                best = max(best or (0, 0), ((score + 75 * n) // 100, -n))
            if sum(same) >= 12 and 100 * sum(same) >= 75 * len(same):
                easy.add(i)
        if best:
            want[i] = (best[0], -best[1])
    got = {i: (r.n_same, r.n_compared) for (i, _), r in _found(spark, docs, [(0, item)]).items()}
    assert got == want and easy <= want.keys()


@pytest.mark.parametrize("most", [s.MOST_SEEDS, 0])
def test_rows_that_share_an_id_are_judged_by_their_own_text(spark, monkeypatch, most):
    monkeypatch.setattr(s, "MOST_SEEDS", most)
    rng = random.Random(13)
    one, two, plain = _words(rng, 30), _words(rng, 9), _words(rng, 50)
    rows = [(1, one), (1, plain), (1, one[:15] + plain), (1, one), (None, two), (None, plain), (None, None)]
    docs = spark.createDataFrame([(i, w and " ".join(w)) for i, w in rows], "doc_id long, text string")
    items = spark.createDataFrame([(5, " ".join(one)), (5, " ".join(two)), (None, "never seen")], "item_id long, text string")
    got = sorted((r.doc_id or 0, r.n_same) for r in s.contaminated(docs, items).collect())
    assert got == [(0, 9), (1, 15), (1, 30)]
    assert sorted((r.doc_id or 0, r.text or "") for r in s.clean(docs, items).collect()) == sorted([(1, " ".join(plain)), (0, " ".join(plain)), (0, "")])
