"""Passages that lower documents hold only in part."""

import random

import numpy as np

from blockfill.llm import passages

SYLLABLES = "ba de fi go lu ma ne pi ro su ta ve".split()


def text(rng, n):
    return ["".join(rng.choice(SYLLABLES) for _ in range(3)) for _ in range(n)]


def test_copies_of_a_passage_beside_lower_fragments(spark):
    rng = random.Random(11)
    rows, want = [], {}
    for k in range(30):
        passage = text(rng, 50 + k % 6)
        for j, part in enumerate((passage[:30], passage[-40:], passage[3:48])):
            rows.append((10 * k + j, " ".join(text(rng, 20) + part + text(rng, 20))))
        for j in (5, 6):
            rows.append((10 * k + j, " ".join(text(rng, 10 * j) + passage + text(rng, 15))))
            want[10 * k + j] = (10 * j, 10 * j + len(passage))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {}
    for r in passages.repeated_passages(df).collect():
        got.setdefault(r.doc_id, []).append((r.start, r.end))
    assert set(got) == set(want)
    missed = [i for i, (s, e) in want.items() if not any(a <= s and b >= e for a, b in got[i])]
    assert not missed


def changed(rng, words, n):
    out = list(words)
    for i in rng.sample(range(len(out)), n):
        out[i] = "other" + str(rng.randrange(1000))
    return out


def test_near_passages_and_repeated_ids(spark):
    rng = random.Random(12)
    rows, pairs = [], []
    for k in range(120):
        passage = text(rng, 60)
        for j, part in enumerate((passage, changed(rng, passage, 2))):
            rows.append((1000 + 10 * k + j, " ".join(text(rng, 40) + part + text(rng, 30))))
        pairs.append((1000 + 10 * k, 1000 + 10 * k + 1))
    plain = {i for i, _ in rows}
    beside = []
    for k in range(40):  # near copies, and two lower documents with half of the passage each
        passage = text(rng, 70)
        for j, part in enumerate((passage[:38], passage[-38:], passage, changed(rng, passage, 2))):
            rows.append((5000 + 10 * k + j, " ".join(text(rng, 20) + part + text(rng, 20))))
        beside.append(5000 + 10 * k + 2)
    exact = text(rng, 55)
    first = " ".join(text(rng, 30) + exact)
    rows += [(1, first), (2, " ".join(text(rng, 30))), (2, " ".join(exact + text(rng, 20))), (1, first)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {}
    for r in passages.repeated_passages(df).collect():
        got.setdefault(r.doc_id, []).append((r.start, r.end, r.other_id))
    # A window of 60 words with two words changed keeps four of five shingles unless the changes are under five words from its ends.
    hit = sum(a in got and b in got for a, b in pairs)
    assert hit >= 0.9 * len(pairs)
    assert sum(i in got for i in beside) >= 0.85 * len(beside)
    assert any(s <= 30 and e >= 85 and o == 2 for s, e, o in got[1]) and any(s == 0 and e >= 55 and o == 1 for s, e, o in got[2])
    assert not [i for i in plain if i in got and any(e - s > 66 for s, e, _ in got[i])]


def test_longest_stretch_against_all_stretches():
    rng = np.random.default_rng(3)
    for _ in range(300):
        score = np.where(rng.random(rng.integers(1, 60)) < 0.75, 1, -4)
        for i in np.flatnonzero(score > 0):
            sizes = [b - a for a in range(i + 1) for b in range(i + 1, len(score) + 1) if score[a] > 0 and score[b - 1] > 0 and score[a:b].sum() >= 0]
            start, end = passages.longest(score, int(i))
            assert start <= i <= end and score[start : end + 1].sum() >= 0 and end - start + 1 == max(sizes)


def test_a_changed_word_does_not_cut_a_passage():
    rng = np.random.default_rng(4)
    for size in (51, 52, 55, 60):
        for at in range(size):
            w = rng.integers(0, 1 << 60, size + 40).astype(np.uint64)
            v = np.concatenate([w[20 : 20 + size], rng.integers(0, 1 << 60, 30).astype(np.uint64)])
            v[at] += np.uint64(1)
            a, b = passages.shingles(w, 5), passages.shingles(v, 5)
            same = np.flatnonzero(a[20 : 20 + size - 4] == b[: size - 4])
            if len(same) < 0.8 * (size - 4):
                continue
            for i in (int(same[0]), int(same[-1])):
                got = passages.stretches(a, b, [(20 + i, i)])
                inside = (0 if at >= 5 else at + 1), (size if at < size - 5 else at)
                assert inside[1] - inside[0] < 50 or any(x <= inside[0] and y >= inside[1] for _, _, x, y in got)
