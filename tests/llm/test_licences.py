"""Licence notices among prose: short ones, wrapped ones, other licences, and a plain search for whole templates."""

import random
from collections import Counter

import numpy as np

from blockfill.llm import licences

WORDS = "the of and salt river stone cloud wind paper green window letter number iron house garden music winter summer bread".split()


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def test_planted_notices_against_a_plain_search(spark):
    rng = random.Random(8)
    rows, want = [], {}
    templates = [(f, t) for f, ts in licences.TEMPLATES.items() for t in ts]
    for k in range(150):
        family, notice = templates[k % len(templates)]
        rows.append((k, "\n".join([prose(rng, 30), notice, prose(rng, 20)])))
        want[k] = family
    for k, (family, notice) in enumerate(t for t in templates if len(t[1].split()) > 20):  # wrapped at about 40 columns
        lines, words = [""], notice.split()
        for w in words:
            lines[-1] += ("" if not lines[-1] else " ") + w
            if len(lines[-1]) > 40:
                lines.append("")
        rows.append((1000 + k, prose(rng, 20) + "\n\n" + "\n".join(x for x in lines if x) + "\n\n" + prose(rng, 20)))
        want[1000 + k] = family
    rows += [(2000 + k, "\n".join([prose(rng, 25), f"Licensed under the {name}.", prose(rng, 9)])) for k, name in enumerate(licences.OTHERS[:6])]
    rows += [(3000 + k, "\n".join(prose(rng, 40) for _ in range(4))) for k in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    lines = [x for _, t in rows for x in t.split("\n") if x and not any(n in x for _, n in templates)]
    model = licences.train(lines)
    got = {}
    for r in licences.scan(df, model).where("confirmed").collect():
        got.setdefault(r.doc_id, set()).add(r.family)
    missed = [k for k, f in want.items() if f not in got.get(k, ())]
    assert not missed and not [k for k in got if k not in want]
    assert all(got[k] == {"proprietary"} for k in want if want[k] == "proprietary")


def test_no_anchor_words(spark):
    model = licences.train([])
    model.anchors.clear()
    assert licences.scan(spark.createDataFrame([(1, "All rights reserved."), (2, None), (3, "")], "doc_id long, text string"), model).count() == 0


def corpus(rng):
    """Over 7000 lines: more than a bounded sample would draw, with words that only long lines, later lines of a text, or few texts have."""
    rows = [(k, prose(rng, 12) + "\n" + prose(rng, 9)) for k in range(3500)]
    rows += [(5000 + k, prose(rng, 500) + " universal") for k in range(20)]  # over 2000 characters each
    rows += [(6000, "\n".join(["software of the garden"] * 3 + [f"{prose(rng, 5)} affero permitted {prose(rng, k % 7)}" for k in range(40)] + [f"{prose(rng, 3)} creative {prose(rng, 3)}" for _ in range(9)]))]
    rows += [(7000 + k, f"{prose(rng, 8)}\nReleased under the MIT License.\n{prose(rng, 8)}") for k in range(30)]
    return rows + [(8000, None), (8001, ""), (8002, "\n\n"), (None, "All rights reserved.\nbinary river")]


def test_anchors_and_words_come_from_all_lines(spark, tmp_path, monkeypatch):
    rows = corpus(random.Random(3))
    spark.createDataFrame(rows, "doc_id long, text string").repartition(5).write.parquet(str(tmp_path / "documents.parquet"))
    monkeypatch.setattr(licences, "scan", lambda docs, model: model)
    model = licences.op1_licence_scan(spark, str(tmp_path))
    lines = [x for _, t in rows for x in (t or "").split("\n") if x and "License" not in x and "reserved" not in x]
    seen = Counter(w for x in lines for w in set(licences.WORD.findall(x.lower())))
    named = {w for ts in (*licences.TEMPLATES.values(), *licences.NAMES.values()) for t in ts for w in licences.WORD.findall(t.lower())}
    assert len(lines) > 7000 and seen["universal"] == 20 and seen["permitted"] == 40
    want = {w for w in named if w[0].isalpha() and len(w) > 1 and seen[w] * 500 <= len(lines)}
    assert set(model.anchors) == want and "universal" not in want and "permitted" not in want and {"software", "creative", "binary", "mit"} <= want


def test_unknown_lines_are_counted_whole(spark):
    rng = random.Random(5)
    rows = corpus(rng)
    wrapped = "This program is free software: you can redistribute it and/or modify it\nunder the terms of the GNU General Public License as published by\nthe Free Software Foundation, either version 3 of the License."
    rows += [(9000, f"{prose(rng, 4)}\n\n{wrapped}\n\nthe software river\nLicensed under the MIT license."), (9001, "Released under CC0 1.0."), (9002, "GPLv3 or MPL 2.0")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    tally = licences.tally_all(df)
    got = {(r.held, bytes(r.vector)): r.n for r in licences.unknown_vectors(df, tally.anchors()).collect()}
    anchors = set(tally.anchors())
    want = Counter()
    for _, t in rows:
        for x in (t or "").split("\n"):
            if x and anchors & set(licences.WORD.findall(x.lower())) and x not in wrapped and not any(w in x for w in ("License", "reserved", "CC0", "GPL")):
                want[licences.held_back(x), licences.vector(x).tobytes()] += 1
    assert sum(want.values()) == 3 + 9 + 1 + 1 and got == want  # software, creative, binary, and the line after the wrapped notice


def test_one_model_whether_lines_are_collected_or_not(spark):
    rng = random.Random(6)
    words = WORDS + sorted(licences.NAMED)
    rows = [(k, prose(rng, 10)) for k in range(40000)] + [(50000 + k, f"{prose(rng, 4)} {rng.choice(words)} {rng.choice(words)} {prose(rng, 4)}") for k in range(900)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    a, b, c = licences.fit(df, rounds=5), licences.fit(df, at_once=0, rounds=5), licences.train([t for _, t in rows], rounds=5)
    for m in (b, c):
        assert np.allclose(a.weight, m.weight, atol=1e-10) and np.allclose(a.bias, m.bias, atol=1e-10)
        assert (a.temperature, a.cutoff, a.anchors) == (m.temperature, m.cutoff, m.anchors)


def test_cutoff_holds_for_all_lines_held_back(spark):
    rng = random.Random(7)
    rows = [(k, prose(rng, 10)) for k in range(30000)] + [(60000 + k, f"{prose(rng, 3)} public {prose(rng, k % 5)} software {k}") for k in range(55)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    model = licences.fit(df)
    back = [x for _, x in rows if "public" in x and licences.held_back(x)]
    assert len(back) > 5 and (model.cutoff == 0.9 or not [x for x in back if model.scores(x)[:-1].max() >= model.cutoff])
    assert not licences.scan(df, model).count()
