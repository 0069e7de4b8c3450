"""Licence scans: a trained paragraph classifier, confirmed by templates.

A paragraph is a line or, where that confirms nothing, the lines around it up to a blank one, as notices are often wrapped. A softmax
regression over word 1- and 2-grams (sparse: only n-grams of notices carry weights) gives each licence family, or ``unknown``, a
probability. It is trained on phrasings of the families' names that are no templates (``phrasings``), on variants of the templates (words left
out, changed, cut, put between other words), and, as unknowns, on the same phrasings of licences outside the families, on notices' words in other company,
and on the corpus itself. A quarter of all is held back (of the corpus: by a hash of the line) to calibrate: a temperature that makes the
probabilities honest, and the cutoff, in steps of 1 / ``UNITS``, below which a line is unknown, so that at most ``FALSE`` of the held-back unknowns pass,
of the composed ones and of the corpus's; it is 0.5 at least and 0.9 at most. A family is *confirmed* if the paragraph also
covers enough of one of its templates, word pair by word pair; numbers in the notice (versions) must agree.

Only lines with an anchor, a template word that the corpus hardly ever has, can be confirmed, so only these are
classified; every text is searched for anchors in whole.

Nothing is drawn from the corpus; ``fit`` reads all lines of all texts twice. First, lines that name no licence are counted by the words they have, which gives the anchors and
the words set around variants. Then all lines with an anchor that belong to no notice, the ones a scan would have to call unknown, are counted by their n-grams:
equal sets are one row with a number, and each step of the regression sums over all rows. Up to ``AT_ONCE`` different sets, the rows come to the driver; more stay
in the shared folder, and each step is a pass over them. The result is the same.

Nulls: a null text has no lines. Rows are judged one by one; repeated ids give repeated rows.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, pick, slices, store

#: Usual notices by family (fixed values).
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction.",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License.",
    ),
    "GPL-2.0": ("This work is licensed under the GNU General Public License, version 2.",),
    "LGPL": ("This library is licensed under the GNU Lesser General Public License.",),
    "BSD-3-Clause": (
        "Licensed under the BSD 3-Clause License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",
    ),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC0": ("Released under CC0 1.0.", "To the extent possible under law the author has waived all copyright and related rights to this work."),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0.",),
    "proprietary": ("All rights reserved.", "All rights reserved. Copyright the authors.", "Confidential and proprietary. Unauthorized copying of this file is prohibited."),
}
#: How licences are named and introduced where no template is used, and names outside the families (fixed values).
NAMES: dict[str, tuple[str, ...]] = {
    "MIT": ("MIT License", "MIT licence", "Expat License", "MIT/X11 license"),
    "Apache-2.0": ("Apache License 2.0", "Apache-2.0 license", "Apache Software License, Version 2.0"),
    "GPL-3.0": ("GNU GPL version 3", "GPLv3", "GNU General Public License v3.0", "GPL 3.0"),
    "GPL-2.0": ("GNU GPL version 2", "GPLv2", "GNU General Public License v2.0", "GPL 2.0"),
    "LGPL": ("GNU LGPL", "Lesser General Public License", "GNU Lesser GPL, version 2.1"),
    "BSD-3-Clause": ("BSD 3-Clause License", "three-clause BSD license", "New BSD License", "BSD-style license"),
    "CC-BY-4.0": ("Creative Commons Attribution 4.0 license", "CC BY 4.0"),
    "CC-BY-SA-4.0": ("Creative Commons Attribution-ShareAlike 4.0 license", "CC BY-SA 4.0"),
    "CC-BY-NC-4.0": ("Creative Commons Attribution-NonCommercial 4.0 license", "CC BY-NC 4.0"),
    "CC0": ("CC0 1.0 Universal", "Creative Commons Zero"),
    "MPL-2.0": ("Mozilla Public License 2.0", "MPL 2.0"),
    "proprietary": ("terms of a confidential agreement; all rights reserved", "owner's proprietary terms, all rights reserved"),
}
HEADS = ("Licensed under the", "Released under the", "Distributed under the terms of the", "This software is available under the", "Use of this source code is governed by the", "Published under the", "The code is under the", "See the file for the", "Made available under a")
OTHERS = ("Eclipse Public License", "zlib License", "Unlicense", "Boost Software License", "Artistic License", "European Union Public Licence", "ISC License", "Open Font License", "driving license", "fishing licence", "site license of the school", "copyright law of the land", "public order act")
UNKNOWN = "unknown"
MOST_LINES, LONGEST, FALSE, COVER = 6000, 2000, 0.001, 0.8
#: Different sets of n-grams that the driver takes; those of a stored piece beyond that; rows of a block; sets that a task counts before it hands them on; steps of
#: the cutoff; one line of so many may have an anchor.
AT_ONCE, PIECE, BLOCK, FLUSH, UNITS, RARE = 8192, 16384, 2048, 20000, 10000, 500
TEMPERATURES = (0.05, 0.1, 0.2, 0.3, 0.5, 0.7, 1.0, 1.5, 2.0)
WORD = re.compile(r"[a-z]+|[0-9]+(?:\.[0-9]+)*")
#: A line that has one of these, or begins a word with one of ``SHORT``, may be a notice or a part of one, and is not learned as unknown.
TELLING = ("licens", "licenc", "copyright", "redistribut", "creative commons", "rights reserved", "proprietary", "permission is hereby", "waived all")
SHORT = {x: re.compile(rf"(?<![a-z]){y}") for x, y in {"cc0": "cc0", "cc by": "cc by", "gpl": "l?gpl", "mpl 2": "mpl 2"}.items()}
#: Stands for every word that no template, name or introduction has.
ELSE = "zzz"


def grams(line: str) -> list[str]:
    w = WORD.findall(line.lower())
    return w + [f"{a} {b}" for a, b in zip(w, w[1:], strict=False)]


@dataclass
class Model:
    families: list[str]
    vocabulary: dict[str, int]
    weight: np.ndarray  # n-grams x families
    bias: np.ndarray
    temperature: float
    cutoff: float
    anchors: list[str]

    def vector(self, line: str) -> list[int]:
        return sorted({self.vocabulary[g] for g in grams(line) if g in self.vocabulary})

    def scores(self, line: str) -> np.ndarray:
        z = (self.weight[self.vector(line)].sum(0) + self.bias) / self.temperature
        e = np.exp(z - z.max())
        return e / e.sum()

    def judge(self, line: str) -> tuple[str, float, bool, float]:
        """Family (or unknown), its probability, whether a template confirms it, and how much of the template is covered."""
        p = self.scores(line)
        k = int(p.argmax())
        family = self.families[k]
        if family == UNKNOWN or p[k] < self.cutoff:
            return UNKNOWN, float(p[k]), False, 0.0
        cover = coverage(line, family)
        return family, float(p[k]), cover >= COVER, cover


def coverage(line: str, family: str) -> float:
    """The largest share of a template's words and word pairs that the line has; 0 where a template's number is missing."""
    have = set(grams(line))
    best = 0.0
    for t in TEMPLATES[family]:
        need = grams(t)
        if all(g in have for g in need if g[0].isdigit() and " " not in g):
            best = max(best, sum(g in have for g in need) / len(need))
    return best


def variants(rng: np.random.Generator, noise: Callable[[int], list[str]], each: int = 60) -> list[tuple[str, str]]:
    """Notices with words left out or changed, cut short, and set between words of the corpus."""
    out = []
    for family, texts in TEMPLATES.items():
        for t in texts:
            words = t.split()
            for k in range(each):
                w = list(words)
                if k % 3 == 1:
                    w = [x for x in w if rng.random() > 0.1] or w
                if k % 3 == 2 and len(w) > 12:
                    a = int(rng.integers(0, len(w) // 2))
                    w = w[a : a + max(8, len(w) // 2)]
                if k % 2:
                    w = noise(int(rng.integers(0, 12))) + w + noise(int(rng.integers(0, 12)))
                out.append((" ".join(w), family))
    return out


def phrasings(each: int = 20) -> list[tuple[str, str]]:
    """Introductions and names, in turn: families' names, and names that belong to none."""
    out = [(f"{HEADS[k % len(HEADS)]} {name}{('.', '')[k % 2]}", family) for family, names in NAMES.items() for name in names for k in range(each)]
    return out + [(f"{HEADS[k % len(HEADS)]} {name}.", UNKNOWN) for name in OTHERS for k in range(each)]


#: All n-grams that carry weights, and the words that may be anchors (fixed values).
VOCABULARY = {g: i for i, g in enumerate(sorted({g for ts in TEMPLATES.values() for t in ts for g in grams(t)} | {g for t, _ in phrasings(len(HEADS)) for g in grams(t)}))}
NAMED = {w for ts in (*TEMPLATES.values(), *NAMES.values()) for t in ts for w in WORD.findall(t.lower())}
READ = frozenset(g for g in VOCABULARY if " " not in g)
FAMILIES = [*TEMPLATES, UNKNOWN]


def telling(low: str) -> bool:
    """Whether a text in lower case names a licence."""
    return any(x in low for x in TELLING) or any(x in low and y.search(low) for x, y in SHORT.items())


@dataclass
class Tally:
    """Lines that name no licence: their number, their different words summed over lines, and the lines that have each word of the vocabulary."""

    lines: int = 0
    words: int = 0
    seen: Counter[str] = field(default_factory=Counter)

    def add(self, lines: Iterable[str]) -> None:
        for line in lines:
            if line and not telling(low := line.lower()):
                have = set(WORD.findall(low))
                self.lines += 1
                self.words += len(have)
                self.seen.update(have & READ)

    def anchors(self) -> list[str]:
        return sorted(w for w in NAMED if w[0].isalpha() and len(w) > 1 and self.seen[w] * RARE <= self.lines)


def vector(line: str) -> np.ndarray:
    return np.array(sorted({VOCABULARY[g] for g in grams(line) if g in VOCABULARY}), np.uint16)


def dense(vectors: list[bytes]) -> np.ndarray:
    x = np.zeros((len(vectors), len(VOCABULARY)))
    x[np.repeat(np.arange(len(vectors)), [len(v) // 2 for v in vectors]), np.frombuffer(b"".join(vectors), np.uint16)] = 1
    return x


def held_back(line: str) -> bool:
    return zlib.crc32(line.encode()) % 4 == 0


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def amount(x: np.ndarray, n: np.ndarray) -> np.ndarray:
    return np.array([n.sum()])


def slope(x: np.ndarray, n: np.ndarray, y: np.ndarray | int, weight: np.ndarray, bias: np.ndarray) -> np.ndarray:
    """The gradient of the cross-entropy of rows x, each counted n times: of the weights, and in the last row of the bias."""
    p = softmax(x @ weight + bias)
    p[np.arange(len(x)), y] -= 1
    p *= n[:, None]
    return np.vstack([x.T @ p, p.sum(0)]).ravel()


def losses(x: np.ndarray, n: np.ndarray, y: np.ndarray | int, weight: np.ndarray, bias: np.ndarray) -> np.ndarray:
    """The cross-entropy at each of the temperatures."""
    z = x @ weight + bias
    return np.array([-float(n @ np.log(np.maximum(softmax(z / t)[np.arange(len(x)), y], 1e-300))) for t in TEMPERATURES])


EDGES = np.arange(UNITS + 1) / UNITS


def passing(x: np.ndarray, n: np.ndarray, weight: np.ndarray, bias: np.ndarray, temperature: float) -> np.ndarray:
    """How many rows have which largest probability of a family, in steps of 1 / UNITS."""
    top = softmax((x @ weight + bias) / temperature)[:, :-1].max(1)
    return np.bincount(np.searchsorted(EDGES, top, side="right") - 1, n, UNITS + 1)


def lowest(counts: np.ndarray) -> float:
    """The least step that at most FALSE of the rows reach."""
    reach = np.append(np.cumsum(counts[::-1])[::-1], 0)
    return int(np.argmax(reach <= counts.sum() * FALSE)) / UNITS


#: Sums a function of blocks (x, n) over all lines of the corpus that are learned from, or (True) held back.
Over = Callable[[Callable[[np.ndarray, np.ndarray], np.ndarray], bool], np.ndarray]


def here(rows: list[tuple[bool, bytes, int]]) -> Over:
    """Over rows (held, vector, n) in memory."""
    part = {}
    for held in (False, True):
        some = sorted((v, n) for h, v, n in rows if h == held)
        part[held] = (dense([v for v, _ in some]), np.array([n for _, n in some], np.float64))
    return lambda f, held: f(*part[held])


def spread(rows: DataFrame) -> Over:
    """Over stored rows (held, vector, n): each task sums its own, the driver adds one array a task."""

    def over(f, held):
        def run(batches):
            total = None
            for batch in batches:
                for at in range(0, batch.num_rows, BLOCK):
                    part = batch.slice(at, BLOCK)
                    got = f(dense(part.column(0).to_pylist()), np.asarray(part.column(1)).astype(np.float64))
                    total = got if total is None else total + got
            if total is not None:
                yield pa.record_batch([pa.array([total.astype(np.float64).tobytes()], pa.binary())], names=["part"])

        parts = rows.where(F.col("held") == F.lit(held)).select("vector", "n").mapInArrow(run, "part binary").collect()
        return sum((np.frombuffer(bytes(r["part"]), np.float64) for r in parts), np.zeros(1))

    return over


def learn(tally: Tally, over: Over, seed: int = 5, rounds: int = 250, rate: float = 2.0) -> Model:
    rng = np.random.default_rng(seed)
    # Words around notices come as often as in the corpus; those that no n-gram has are all the same.
    common = sorted(w for w, n in tally.seen.items() if n)
    chance = np.array([tally.seen[w] for w in common] + [max(tally.words - sum(tally.seen.values()), 1)], np.float64)
    ladder = np.cumsum(chance / chance.sum())

    def noise(k: int) -> list[str]:
        return [([*common, ELSE])[min(int(i), len(common))] for i in np.searchsorted(ladder, rng.random(k), side="right")]

    # Notices' own words in other company: prose that uses them without giving a licence.
    pool = [w for ts in TEMPLATES.values() for t in ts for w in t.split()]
    data = variants(rng, noise) + phrasings()
    data += [(" ".join(rng.choice(pool, int(rng.integers(1, 4)))) + " " + " ".join(noise(12)), UNKNOWN) for _ in range(600)]
    order = rng.permutation(len(data))
    back, used = order[: len(order) // 4], order[len(order) // 4 :]
    x, y = dense([vector(t).tobytes() for t, _ in data]), np.array([FAMILIES.index(f) for _, f in data])
    last = len(FAMILIES) - 1

    def shares(rows: np.ndarray, lines: float) -> tuple[np.ndarray, float]:
        """What one composed row and one line of the corpus count: families and unknowns weigh the same, and of the unknowns, composed ones and the corpus do."""
        n = 1 / np.maximum(np.bincount(y[rows], minlength=len(FAMILIES)), 1)[y[rows]] / len(FAMILIES)
        if lines:
            n[y[rows] == last] /= 2
        return n, 1 / len(FAMILIES) / 2 / max(lines, 1)

    lines = {held: float(over(amount, held)[0]) for held in (False, True)}
    n, each = shares(used, lines[False])
    xs, ys = x[used], y[used]
    weight, bias = np.zeros((len(VOCABULARY), len(FAMILIES))), np.zeros(len(FAMILIES))
    for _ in range(rounds):
        g = slope(xs, n, ys, weight, bias)
        if lines[False]:
            w, b = weight, bias
            g = g + each * over(lambda x, n: slope(x, n, last, w, b), False)
        g = g.reshape(-1, len(FAMILIES))
        weight = weight - rate * (g[:-1] + 1e-4 * weight)
        bias = bias - rate * g[-1]
    n, each = shares(back, lines[True])
    loss = losses(x[back], n, y[back], weight, bias)
    if lines[True]:
        loss = loss + each * over(lambda x, n: losses(x, n, last, weight, bias), True)
    temperature = TEMPERATURES[int(loss.argmin())]
    composed = back[y[back] == last]
    cutoff = max(0.5, lowest(passing(x[composed], np.ones(len(composed)), weight, bias, temperature)))
    if lines[True]:
        cutoff = max(cutoff, lowest(over(lambda x, n: passing(x, n, weight, bias, temperature), True)))
    return Model(FAMILIES, VOCABULARY, weight, bias, temperature, min(cutoff, 0.9), tally.anchors())


def train(lines: list[str], rounds: int = 250) -> Model:
    """A model of the given lines alone."""
    tally = Tally()
    tally.add(lines)
    anchors, n = tally.anchors(), Counter()
    if anchors:
        for line in lines:
            n.update((held_back(x), vector(x).tobytes()) for x in unknown_lines(line, finder(anchors)))
    return learn(tally, here([(*k, v) for k, v in n.items()]), rounds=rounds)


def each_text(batches: Iterable[pa.RecordBatch], column: int) -> Iterator[str]:
    for batch in batches:
        for a, b in slices(batch.column(column)):
            yield from (t for t in batch.column(column).slice(a, b - a).to_pylist() if t)


def tally_all(docs: DataFrame) -> Tally:
    """The tally of all lines of all texts; a task hands on one row for each word of the vocabulary at most."""

    def run(batches):
        part = Tally()
        for text in each_text(batches, 0):
            part.add(text.split("\n"))
        have = [*part.seen.items(), ("/lines", part.lines), ("/words", part.words)]
        yield pa.record_batch([pa.array([w for w, _ in have], pa.string()), pa.array([n for _, n in have], pa.int64())], names=["word", "n"])

    got = {r["word"]: r["n"] for r in pick(docs, "text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()}
    return Tally(got.pop("/lines", 0), got.pop("/words", 0), Counter(got))


def unknown_vectors(docs: DataFrame, anchors: list[str]) -> DataFrame:
    """(held, vector, n): all lines with an anchor that belong to no notice, counted by the n-grams they have."""

    def run(batches):
        found, counts = finder(anchors), Counter()

        def rows():
            out = pa.record_batch([pa.array([h for h, _ in counts], pa.bool_()), pa.array([v for _, v in counts], pa.binary()), pa.array(counts.values(), pa.int64())], names=["held", "vector", "n"])
            counts.clear()
            return out

        for text in each_text(batches, 0):
            counts.update((held_back(x), vector(x).tobytes()) for x in unknown_lines(text, found))
            if len(counts) >= FLUSH:
                yield rows()
        if counts:
            yield rows()

    base = pick(docs, "text")
    if not anchors:
        base = base.where("false")
    return base.mapInArrow(run, "held boolean, vector binary, n long").groupBy("held", "vector").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, at_once: int = AT_ONCE, rounds: int = 250) -> Model:
    """A model of all lines of all texts. At most ``at_once`` different sets of n-grams come to the driver; the result does not depend on it."""
    tally = tally_all(docs)
    rows, *paths = store(unknown_vectors(docs, tally.anchors()))
    try:
        if (sets := rows.count()) <= at_once:
            over = here([(r["held"], bytes(r["vector"]), r["n"]) for r in rows.collect()])
        else:
            dealt, path = store(rows.repartition(-(-sets // PIECE), "vector").sortWithinPartitions("held", "vector"))
            paths.append(path)
            over = spread(dealt)
        return learn(tally, over, rounds=rounds)
    finally:
        forget(docs.sparkSession, *paths)


def sample_lines(docs: DataFrame, most: int = MOST_LINES) -> list[str]:
    """Up to ``most`` lines, three each of documents drawn by a hash of the id, for trials by ``train``; the query learns from all lines by ``fit``."""
    base = pick(docs, "doc_id", "text").where("text is not null")
    n = base.count()
    if not n:
        return []
    part = base.where(F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30)) < F.lit(int((1 << 30) * min(1.0, most / 3 / n))))
    line = F.expr("explode(slice(shuffled, 1, 3))")
    lines = part.select(F.expr(f"array_sort(transform(filter(split(text, '\\n'), x -> length(x) between 1 and {LONGEST}), x -> named_struct('h', xxhash64(x), 'x', x)))").alias("shuffled")).select(line.alias("r")).select("r.x").limit(most)
    return sorted(r.x for r in lines.collect())


#: Words around a line that are looked at: twice the longest template.
REACH = 2 * max(len(t.split()) for ts in TEMPLATES.values() for t in ts)


def line_around(text: str, first: int, last: int) -> tuple[int, int]:
    end = text.find("\n", last)
    return text.rfind("\n", 0, first) + 1, len(text) if end < 0 else end


def paragraph_around(text: str, start: int, end: int) -> tuple[int, int]:
    """The line before and the lines after, up to a blank one, as far as ``REACH`` words."""
    if start > 1:
        a, b = line_around(text, start - 1, start - 1)
        if text[a:b].strip():
            start = a
    words = len(text[start:end].split())
    while end < len(text) and words < REACH:
        a, b = line_around(text, end + 1, end + 1)
        if not text[a:b].strip():
            break
        words += len(text[a:b].split())
        end = b
    return start, end


def finder(anchors: list[str]) -> re.Pattern[str]:
    return re.compile(r"(?<![a-z])(?:" + "|".join(map(re.escape, anchors)) + r")(?![a-z])")


def lowered(text: str) -> str:
    """Lower case of the same length: that of one character may be two, such characters stay."""
    low = text.lower()
    return low if len(low) == len(text) else "".join(c.lower() if len(c.lower()) == 1 else c for c in text)


def covered(text: str) -> float:
    """The largest share of any template that the text has, 0 if it names no licence."""
    return max(coverage(text, f) for f in TEMPLATES) if telling(text.lower()) else 0.0


def unknown_lines(text: str, found: re.Pattern[str]) -> Iterator[str]:
    """Lines with an anchor that name no licence and are no part of a notice, which would be covered less without them."""
    low, at = lowered(text), 0
    while m := found.search(low, at):
        start, end = line_around(text, m.start(), m.end())
        line = text[start:end]
        if covered(line) < COVER:
            first, last = paragraph_around(text, start, end)
            first = max(first, at)
            before, after = text[first:start].split(), text[end:last].split()
            whole = covered(" ".join(before + line.split() + after)) if before or after else 0.0
            if whole >= COVER and whole > covered(" ".join(before + after)):
                end = last
            elif not telling(line.lower()):
                yield line
        at = end


RESULT = "doc_id long, start long, end long, family string, probability double, confirmed boolean, cover double"


def scan(docs: DataFrame, model: Model) -> DataFrame:
    """Lines for which a family is predicted: doc_id, start, end (code points), family, probability, confirmed, cover."""
    names = [x.split()[0] for x in RESULT.split(", ")]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.bool_(), pa.float64()]

    if not model.anchors:  # nothing is rarer than the corpus: no line can be told from it
        return pick(docs, "doc_id", "text").where("false").selectExpr(*[f"cast(null as {x.split()[1]}) as {x.split()[0]}" for x in RESULT.split(", ")])

    def run(batches):
        found = finder(model.anchors)
        for batch in batches:
            for a, b in slices(batch.column(1)):
                rows = []
                for doc, text in zip(batch.column(0).slice(a, b - a).to_pylist(), batch.column(1).slice(a, b - a).to_pylist(), strict=True):
                    if not text:
                        continue
                    low, at = lowered(text), 0
                    while m := found.search(low, at):
                        start, end = line_around(text, m.start(), m.end())
                        got = model.judge(text[start:end])
                        if not got[2]:
                            first, last = paragraph_around(text, max(start, at), end)
                            if last - first > end - start:
                                wide = model.judge(" ".join(text[first:last].split()))
                                if wide[2]:
                                    start, end, got = first, last, wide
                        if got[0] != UNKNOWN:
                            rows.append((doc, start, end, *got))
                        at = end
                if rows:
                    yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return pick(docs, "doc_id", "text").mapInArrow(run, RESULT)


def op1_licence_scan(spark, sf_dir: str) -> DataFrame:
    """Query: licence notices of all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scan(docs, fit(docs))
