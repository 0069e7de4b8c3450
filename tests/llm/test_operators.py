"""Each operator against a plain version on small tables, with nulls, empty and long texts, repeated rows and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockfill.llm.common import pick
from blockfill.llm import decontaminate, langid, licences, neardup, packing, passages, pii, quality, tokencount, urlfilter

WORDS = "the of and salt river stone cloud wind paper green window letter number iron house garden music winter summer bread".split()
LANGS = {"en": WORDS, "de": "der und nicht schön über straße gehen haus brücke mädchen wörter kälte grün füße auch".split()}


def prose(rng, n, lang="en"):
    return " ".join(rng.choice(LANGS[lang]) + rng.choice(["", "ing", "er", "s"]) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(4)
    base = [prose(rng, rng.randint(60, 200), rng.choice(["en", "de"])) for _ in range(40)]
    out = [(i, t) for i, t in enumerate(base)]
    for i in range(8):  # near copies
        w = base[i].split()
        w[len(w) // 2] = "changed"
        out.append((100 + i, " ".join(w)))
    out += [(200, base[3]), (201, base[3]), (3, base[3])]  # exact copies, one row repeated
    shared = prose(rng, 60)
    out += [(210, prose(rng, 30) + " " + shared + " " + prose(rng, 30)), (211, prose(rng, 50) + " " + shared)]
    out += [(300, None), (301, ""), (302, " \n\t "), (303, "one two"), (None, base[5]), (None, None), (304, "por " * 300), (305, "é" * 20000), (306, prose(rng, 6000))]
    out += [(400, "mail a.b@mail1.example.com now\nip 10.0.0.1 and 300.1.1.1 card 4111 1111 1111 1111 call +1 (017) 555-7713\ntoken = \"04dbebab91ab85687d33eeaaf9ac699e1188f962\"")]
    out += [(401, "first line\nsecond line\nfirst line\nReleased under the MIT License.\nlast"), (402, "!!! ### ***")]
    return out


@pytest.fixture(scope="module")
def docs(spark, rows):
    df = spark.createDataFrame([(i, t, "de" if t and "ü" in t else None if i == 7 else "en", "x", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    # Extra columns whose names clash by case or with results.
    return df.withColumn("node", F.lit(1)).withColumn("kept", F.lit("?")).select("*", F.lit("other").alias("TEXT"))


def empty(docs):
    return docs.where("false")


def test_quality(spark, docs, rows):
    got = [(r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality.judge(docs, spark.createDataFrame([(1, 1), (None, 0), (2, None)], "doc_id long, quality int")).collect()]

    def plain(t):
        t = t or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        seen, dup = set(), 0
        for line in t.split("\n"):
            if re.search(r"[^\x20\x09-\x0D]", line):
                dup += line in seen
                seen.add(line)
        grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        c = Counter(grams)
        covered = {j for i, g in enumerate(grams) if c[g] > 1 for j in range(i, i + 5)}
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(covered), len(w) < 10 or 100 * len(covered) > 20 * len(w)

    assert Counter(got) == Counter((i, *plain(t)) for i, t in rows)
    assert quality.judge(empty(docs), spark.createDataFrame([], "doc_id long, quality int")).count() == 0
    assert {r.doc_id for r in quality.filtered(pick(docs, "doc_id", "text", "lang"), spark.createDataFrame([], "doc_id long, quality int")).collect()} == {i for i, *f in got if not f[-1]}


def test_binomial_bound_and_guarantee(spark):
    exact = sum(__import__("math").comb(50, j) * 0.1**j * 0.9 ** (50 - j) for j in range(3))
    assert quality.binomial_tail(2, 50, 0.1) == pytest.approx(exact)
    feats = spark.range(0, 6000).select(F.col("id").alias("doc_id"), F.lit("en").alias("stratum"), F.lit(100).cast("long").alias("n_words"), F.lit(1000).cast("long").alias("word_chars"), F.when(F.col("id") % 10 == 0, 400).otherwise(0).cast("long").alias("n_symbols"), F.lit(0).cast("long").alias("n_upper"), F.lit(5).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_dup_lines"), F.lit(0).cast("long").alias("n_repeat_words"))
    labels = spark.range(0, 6000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 10 == 0, 0).otherwise(1).alias("quality"))
    cut = quality.certify(feats, labels)
    assert cut.by_stratum["en"] == {"symbols": 0.4}
    assert feats.where(quality.verdict(cut)).count() == 5400
    few = quality.certify(feats.where("doc_id < 100"), labels)
    assert few.by_stratum["en"] == {}  # too few labels to certify anything


def plain_spans(t):
    out = []
    patterns = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))
    for k, (name, p) in enumerate(patterns):
        for m in re.finditer(p, t or ""):
            d = re.sub("[^0-9]", "", m.group())
            luhn = sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(d))) % 10 == 0
            if name == "ip" and max(map(int, m.group().split("."))) > 255 or name == "card" and not (12 <= len(d) <= 19 and luhn) or name == "phone" and not 9 <= len(d) <= 15:
                continue
            out.append((m.start(), k, m.end(), name))
    return ",".join(f"{n}:{s}:{e}" for s, _, e, n in sorted(out))


def test_personal_data(spark, docs, rows):
    rng = random.Random(9)
    more = [(1000 + i, "".join(rng.choice("aé1234567890 .-+()@%_ 12.34 5a.b") for _ in range(rng.randint(0, 120)))) for i in range(400)]
    more += [(2000, "1.2.3.4.5.6.7.8"), (2001, "a@b.c_x@y.z a@b.c.@d.e"), (2002, "9" * 30000 + " " + "1.1.1.1 " * 3000), (2003, "a@" + "b.c" * 4000 + "@" + "x." * 4000)]
    df = spark.createDataFrame([(i, t) for i, t in [*rows, *more]], "doc_id long, text string")
    got = pii.detect(df).select("doc_id", pii.written("base").alias("b"), pii.written("added").alias("a")).collect()
    assert Counter((r.doc_id, r.b) for r in got) == Counter((i, plain_spans(t)) for i, t in [*rows, *more])
    text = dict(rows)[400]
    added = next(r.a for r in got if r.doc_id == 400)
    kind, a, b = next(x for x in added.split(",") if x.startswith("secret")).split(":")
    assert text[int(a) : int(b)] == "04dbebab91ab85687d33eeaaf9ac699e1188f962"
    assert pii.detect(empty(docs)).count() == 0
    clean = {r.doc_id: r for r in pii.redacted(docs, ("doc_id", "text", "lang", "source", "n_chars")).collect()}
    assert "example.com" not in clean[400].text and "[EMAIL]" in clean[400].text and "[SECRET]" in clean[400].text and clean[400].n_chars == len(clean[400].text)
    assert clean[1].text == dict(rows)[1] and clean[300].text is None
    digest = hashlib.sha256(b"").hexdigest()
    assert spark.range(1).select(F.sha2(F.lit("").cast("binary"), 256)).first()[0] == digest


def test_reliabilities_find_the_better_labeler():
    rng = random.Random(3)
    votes = Counter()
    for _ in range(4000):
        y = rng.random() < 0.4
        votes[tuple((1 if (rng.random() < p) == y else -1) for p in (0.95, 0.9, 0.7, 0.6, 0.55))] += 1
    share, chance, belief = pii.reliabilities(sorted(votes.items()))
    assert share == pytest.approx(0.4, abs=0.05)
    good = [c[1][0] - c[1][1] for c in chance]
    assert good[0] > good[2] > good[4]


def test_url_filter(spark):
    urls = ["http://A.Example.com/en/7?x", "https://www.example.com/en/6", "http://x.com/EN/7", "http://notexample.net/de/8", "http://example.net/de/8/z#t", "b.org/es/", None, "", "x://y.org/es/?q", "http://m.ads-track.example.com/fr/1", "http://evilcom/en/", "http://com/en/", "http://ads-track.x.com/consent/a", "://", "http://a/b\nc?d"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("host", F.lit(0))

    rules = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]

    def plain(u):
        if not u or "://" not in u:
            return "", "", None
        rest = u.split("://", 1)[1]
        host = re.match(r"[^/?#]*", rest).group()
        path = re.match(r"[^?#]*", rest[len(host) :]).group()
        host = "".join(c.lower() if c.isascii() else c for c in host)
        fit = [(len(h + p), h + p) for h, p, _ in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        return host, path, max(fit)[1] if fit else None

    got = {r.page_id: (r.host, r.path, r.rule) for r in urlfilter.judge(df).collect()}
    assert got == {i: plain(u) for i, u in enumerate(urls)}
    verdict = {r.page_id: r.verdict for r in urlfilter.judge(df).collect()}
    assert verdict[0] == "allow" and verdict[1] == "block" and verdict[9] == "block" and verdict[12] == "allow" and verdict[6] == "allow"
    assert urlfilter.judge(df.where("false")).count() == 0
    every = urlfilter.PLACE_RULES + urlfilter.PATTERN_RULES
    assert urlfilter.without_token(every) == []
    loose = [*every, urlfilter.pattern_rule("odd", r"\?|x\.com$|/EN/", "block", ())]
    listed = urlfilter.rule_table(spark, loose)
    table = lambda d: sorted(map(str, d.collect()))
    assert urlfilter.rules_from(listed) == loose
    more = df.union(df).union(spark.createDataFrame([(99, "http://long.com/" + "a/" * 20000, 0)], "page_id long, url string, host int"))
    assert table(urlfilter.judge(more, loose)) == table(urlfilter.judge_by_join(more, listed))


def test_packing(spark, docs, rows):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    got = [r.asDict() for r in packing.pack(docs).collect()]
    by = defaultdict(list)
    for r in got:
        by[r["doc_id"]].append(r)
    want = defaultdict(list)
    for i, t in rows:
        want[i].append(np.array(tok.encode(t or "", add_special_tokens=False).ids + [2], "<u4"))
    for i, texts in want.items():
        assert sum(r["length"] for r in by[i]) == sum(map(len, texts))
        if len(texts) == 1:
            at = 0
            for r in sorted(by[i], key=lambda r: r["start"]):
                assert r["start"] == at and r["ids_crc32"] == zlib.crc32(texts[0][at : at + r["length"]].tobytes()) and r["doc_tokens"] == len(texts[0])
                at += r["length"]
    seqs = defaultdict(list)
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in seqs.values():
        parts.sort()
        assert all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:], strict=False)) and parts[0][0] == 0
        total = sum(n for _, n in parts)
        assert total == 4096 or total & (total - 1) == 0
    assert packing.pack(empty(docs)).count() == 0


def test_encoder_equals_tokenizer():
    e = packing.WordEncoder(packing.default_tokenizer())
    rng = random.Random(1)
    signs = "aB c'sE'T lD.,_-²¼½ª ºµßÀÿŉĲſ×÷¡«»\t\n\r\xa00123#'re'VE'll!!\xad`~[]^{|}@:;?/İΣς漢<|endoftext|>"
    texts = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 50))) for _ in range(2000)] + ["<|endoftext|>a", "", "".join(map(chr, range(32, 127))) + "".join(map(chr, range(0xA0, 0x180)))]
    for a in range(0, len(texts), 200):
        for t, ids in zip(texts[a : a + 200], e.encode(texts[a : a + 200]), strict=True):
            assert list(ids) == e.tokenizer.encode(t, add_special_tokens=False).ids


def test_token_counts(spark, docs, rows):
    c = tokencount.counter(tokencount.default_tokenizer())
    rng = random.Random(2)
    for k in range(300):
        text = "".join(rng.choice("ab  \n\n1'é.s t") for _ in range(rng.randint(0, 300)))
        edits = [(s, s + rng.randint(0, 30), "".join(rng.choice("ab  \n'1s") for _ in range(rng.randint(0, 5)))) for s in (rng.randint(0, len(text)) for _ in range(k % 6))]
        out = text
        for s, e, r in reversed(tokencount.in_order(edits, len(text))):
            out = out[:s] + r + out[e:]
        got = tokencount.recount(text, edits, c)
        assert got[0] == len(c.encoding.encode_ordinary(text)) and got[2] == len(c.encoding.encode_ordinary(out))
    got = {r.doc_id: r for r in tokencount.count_through(docs, tokencount.cleaning_edits).collect()}
    assert got[401].n_edits == 1 and got[300].n_tokens == 0
    stored = tokencount.trees(docs)
    edits = spark.createDataFrame([(401, 0, 10, "changed"), (300, 0, 1, "x"), (1, 5, 2, "bad")], "doc_id long, start int, end int, replacement string")
    after = {r.doc_id: r for r in tokencount.edited(stored, edits).collect()}
    assert after[401].n_tokens_edited == len(c.encoding.encode_ordinary("changed" + dict(rows)[401][10:])) and after[300].n_tokens_edited == 0 and after[2].n_edits == 0
    assert tokencount.count_through(empty(docs), tokencount.cleaning_edits).count() == 0


def classes_by_brute_force(rows):
    texts = {i: t for i, t in rows if i is not None and t is not None}
    bags = {i: Counter(zip(*[t.split()[k:] for k in range(5)], strict=False)) for i, t in texts.items()}
    root = {i: i for i in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in texts:
        for b in texts:
            if a < b:
                both, union = sum((bags[a] & bags[b]).values()), sum((bags[a] | bags[b]).values())
                if texts[a] == texts[b] or union and both / union >= 0.8:
                    x, y = sorted((find(a), find(b)))
                    root[y] = x
    return {i: find(i) for i in texts}


def test_near_duplicates(docs, rows):
    got = {r.doc_id: r.class_id for r in neardup.near_duplicates(docs).collect() if r.doc_id is not None}
    want = classes_by_brute_force(rows)
    assert {i: c for i, c in got.items() if i in want} == want and got[300] == 300
    kept = [r.doc_id for r in neardup.first_of_each(docs, ("doc_id", "text", "lang", "source", "n_chars")).collect()]
    assert sorted(i for i in kept if i is not None) == sorted([*set(want.values()), 300])
    assert neardup.near_duplicates(empty(docs)).count() == 0


def test_alignment_measures_order():
    rng = np.random.default_rng(5)
    a = rng.integers(0, 1 << 60, 300).astype(np.uint64)
    b = np.concatenate([a[:100], rng.integers(0, 1 << 60, 2).astype(np.uint64), a[103:]])
    assert 0.9 < neardup.aligned_similarity(a, b) < 1 and neardup.aligned_similarity(a, a) == 1
    assert neardup.aligned_similarity(a, np.concatenate([a[150:], a[:150]])) < 0.8
    runs = neardup.banded(a[:50], np.delete(a[:50], 20), 5)
    assert sorted((i, j, n) for i, j, n in runs) == [(0, 0, 20), (21, 20, 29)]


def test_decontamination(spark, docs, rows):
    rng = random.Random(8)
    items = [(i, prose(rng, 40)) for i in range(12)] + [(90, None), (91, ""), (92, "tiny"), (93, "short but long enough item")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    planted = []
    for i, t in items[:12]:
        s = list(t)
        for _ in range(len(s) // 40):
            s[rng.randrange(len(s))] = "z"
        planted.append((500 + i, prose(rng, 30) + "\n" + ("".join(s) if i % 2 else t.upper()) + " " + prose(rng, 30)))
    planted.append((600, "x " + items[-1][1] + " y"))
    df = spark.createDataFrame([*rows, *planted], "doc_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.leaks(df, bench).collect()}
    assert got == {(500 + i, i) for i in range(12)} | {(600, 93)}
    left = {r.doc_id for r in decontaminate.clean(df, bench, ("doc_id", "text")).collect()}
    assert left == {i for i, _ in rows}
    old = decontaminate.BLOCK_CHARS
    assert len(list(decontaminate.blocks(bench, 500))) > 1 and old == decontaminate.BLOCK_CHARS
    assert decontaminate.leaks(empty(docs), bench).count() == 0 and decontaminate.leaks(df, bench.where("false")).count() == 0


def test_passages(docs, rows):
    got = defaultdict(list)
    for r in passages.repeated_passages(docs).collect():
        got[r.doc_id].append((r.start, r.end))
    grams = defaultdict(set)
    texts = {i: t.split() for i, t in rows if i is not None and t is not None}
    for i, w in texts.items():
        for k in range(len(w) - 49):
            grams[tuple(w[k : k + 50])].add(i)
    want = {i for ids in grams.values() if len(ids) > 1 for i in ids}
    assert want <= set(got) and 210 in got and 211 in got
    near = {c for c in (*range(8), *range(100, 108))}
    assert set(got) <= want | near
    assert any(s <= 30 and e >= 90 for s, e in got[210])
    assert passages.repeated_passages(empty(docs)).count() == 0


def test_language(spark):
    rng = random.Random(6)
    rows = [(i, prose(rng, rng.randint(3, 120), "de" if i % 3 == 0 else "en"), "de" if i % 3 == 0 else "en") for i in range(900)] + [(1000, None, "en"), (1001, "123 --- 漢" [:7], "en"), (1002, "é" * 5000, None), (1003, "", "de"), (None, prose(rng, 20), "en")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit("x"))
    model = langid.fit(df)
    got = langid.identify(df, model).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got)
    truth = {i: x for i, _, x in rows if i is not None and i < 900}
    held = [r for r in got if r.held_out and r.doc_id in truth]
    assert held and np.mean([r.lang_pred == truth[r.doc_id] for r in held]) > 0.97
    assert {r.doc_id: r.held_out for r in got if r.doc_id is not None} == {i: zlib.crc32(str(i).encode()) % 4 == 2 for i, *_ in rows if i is not None}
    said = {r.doc_id: r.lang_pred for r in got}
    assert said[1000] == said[1001] == said[1003] == "und" and said[1002] in ("en", "de")
    assert langid.fit(df.where("false")) is None and {r.lang_pred for r in langid.identify(df.limit(3), None).collect()} == {"und"}


def test_licences(spark, docs, rows):
    model = licences.train(licences.sample_lines(docs))
    got = {(r.doc_id, r.family) for r in licences.scan(docs, model).where("confirmed").collect()}
    assert got == {(401, "MIT")}
    assert model.judge("Licensed under the Apache License, Version 2.0.")[::2] == ("Apache-2.0", True)
    assert not model.judge("This work is licensed under the GNU General Public License, version 7.")[2]
    assert model.judge("the river and the stone of the garden")[0] == licences.UNKNOWN
    assert licences.scan(empty(docs), model).count() == 0 and licences.sample_lines(empty(docs)) == []
