"""Near-duplicates inside large buckets: common boilerplate, families of copies, texts in another order."""

import random

import numpy as np
import pytest

from blockfill.llm import neardup
from blockfill.llm.common import flat, words

SYLLABLES = "ba de fi go lu ma ne pi ro su ta ve".split()


def text(rng, n):
    return ["".join(rng.choice(SYLLABLES) for _ in range(3)) for _ in range(n)]


def classes(spark, rows):
    df = spark.createDataFrame([(i, t) for i, t in rows], "doc_id long, text string")
    return {r.doc_id: r.class_id for r in neardup.near_duplicates(df).collect()}


def brute(rows):
    import pyarrow as pa

    ids = [i for i, _ in rows]
    code, _, _, at = words(*flat(pa.array([t for _, t in rows])))
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for x in range(len(ids)):
        for y in range(x):
            if neardup.aligned_similarity(code[at[x] : at[x + 1]], code[at[y] : at[y + 1]]) >= neardup.LEAST:
                a, b = find(ids[x]), find(ids[y])
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_pairs_among_boilerplate(spark):
    rng = random.Random(5)
    common, rows = text(rng, 510), []
    for k in range(400):
        own = text(rng, 90)
        copy = list(own)
        copy[rng.randrange(90)] = "changed"
        rows += [(2 * k, " ".join(common + own)), (2 * k + 1, " ".join(common + copy))]
    got = classes(spark, rows)
    assert [k for k in range(400) if got[2 * k + 1] != 2 * k or got[2 * k] != 2 * k] == []


def test_families_against_all_pairs(spark):
    rng = random.Random(6)
    rows, at = [], 0
    for size, changes in ((60, 6), (40, 3), (30, 12)):
        base = text(rng, rng.randint(100, 160))
        for _ in range(size):
            w = list(base)
            for _ in range(rng.randint(0, changes)):
                w[rng.randrange(len(w))] = rng.choice(text(rng, 3))
            rows.append((at, " ".join(w)))
            at += 1
    half = text(rng, 120)
    for _ in range(40):  # two levels of boilerplate, and blocks in another order
        w = half + text(rng, 30)
        rows.append((at, " ".join(w)))
        rows.append((at + 1, " ".join(w[60:] + w[:60])))
        at += 2
    assert classes(spark, rows) == brute(rows)


@pytest.mark.parametrize("seed", range(3))
def test_similar_texts_share_a_difference_from_the_pivot(seed):
    rng = np.random.default_rng(seed)
    counts, seen = rng.integers(0, 50, 1 << neardup.RARITY_BITS), 0
    new = lambda n: rng.integers(0, 1 << 60, n).astype(np.uint64)
    for _ in range(400):
        p = new(rng.integers(40, 120))
        a = np.concatenate([p[: rng.integers(10, len(p))], new(rng.integers(0, 60))])
        b = a.copy()
        for _ in range(rng.integers(1, 4)):
            b[rng.integers(0, len(b))] += np.uint64(1)
        b = b[: rng.integers(len(b) - 8, len(b) + 1)]
        if neardup.aligned_similarity(a, b) < neardup.LEAST:
            continue
        (near_a, ka, la), (near_b, kb, lb) = neardup.difference(a, p, counts, 30), neardup.difference(b, p, counts, 30)
        seen += not (near_a and near_b)
        assert near_a and near_b or np.intersect1d(ka[:la], kb).size or np.intersect1d(ka, kb[:lb]).size
    assert seen > 20


def test_shingles_are_counted_in_all_texts(spark):
    texts = spark.range(30_000).selectExpr("concat('a b c d ', id) as text")
    assert neardup.rarities(texts).sum() == 30_000


def test_few_pairs_of_a_large_family_are_compared(spark, monkeypatch):
    rng = random.Random(8)
    base, rows = text(rng, 150), []
    for i in range(500):
        w = list(base)
        for _ in range(rng.randint(0, 6)):
            w[rng.randrange(150)] = text(rng, 1)[0]
        rows.append((i, " ".join(w)))
    asked, judge = [], neardup.judge
    monkeypatch.setattr(neardup, "judge", lambda pairs, *more, **named: asked.append(pairs.count()) or judge(pairs, *more, **named))
    assert classes(spark, rows) == brute(rows)
    assert sum(asked) <= 6 * len(rows)


def test_bits_never_exceed_the_difference():
    rng = np.random.default_rng(4)
    for _ in range(300):
        a = rng.integers(0, 1 << 60, rng.integers(1, 400)).astype(np.uint64)
        b = np.concatenate([a[: rng.integers(0, len(a) + 1)], rng.integers(0, 1 << 60, rng.integers(1, 60)).astype(np.uint64)])
        similar = 2 * len(np.intersect1d(a, b)) >= 2 * neardup.needed(len(a), len(b))
        marks = neardup.parities(np.concatenate([a, b]), np.array([len(a), len(b)])).to_pylist()
        assert not similar or [*neardup.close_pairs(np.array([len(a), len(b)]), marks, np.arange(2), None)] == [(0, 1)]


def test_buckets_beyond_one_task_give_the_same_classes(spark, monkeypatch):
    rng = random.Random(9)
    base, rows = text(rng, 120), []
    for i in range(60):
        w = list(base)
        for _ in range(rng.randint(0, 5)):
            w[rng.randrange(120)] = text(rng, 1)[0]
        rows.append((i, " ".join(w)))
    monkeypatch.setattr(neardup, "WHOLE", 8)
    assert classes(spark, rows) == brute(rows)
