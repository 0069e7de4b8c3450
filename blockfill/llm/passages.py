"""Near-duplicate passages by compact windows over min-hashes.

A text is its sequence of shingles of five words. For a hash function, all its stretches of at least ``LEAST`` shingles fall
into few groups that share their least hash: the nodes of the Cartesian tree over the hashes whose span is that long. Each is one
compact window (left end, place of the least, right end); there are about ``2 / LEAST`` of them per shingle. The tree is
not built: its nodes are the runs of equal sliding minima, found by array operations over many texts at once.

1. Keys (hash function, least hash) that windows of two documents or more share are found by an aggregate that combines before the
   shuffle, so a passage in a third of all documents is no hot group.
2. Only windows whose key may be shared (a bitmap of fixed size thins them, a join decides) are kept; each is linked with the
   least document of its key, never with all others; a comparison reports both sides.
3. Links of two documents are joined where their intervals overlap; intervals on which at least ``ENOUGH`` of the ``HASHES`` functions
   agree are candidates. Both texts are compared along each link's diagonal: the best stretch through the link in which four of
   five shingles agree at least is a passage if it has ``WORDS`` words; shorter stretches count where neighbours across an insertion
   join them to that length.
4. The least document of a key may have only part of a passage. Windows that no passage found so far holds are therefore grouped once more,
   by the keys of two overlapping windows of different functions: two documents that share both share them on one
   stretch, whatever a document with one of them does. Steps 2 and 3 are done again with these pairs as keys.
5. What is word for word alike must not hang on any least document: every place where ``WORDS`` words begin, all of whose keys are shared
   and which no stretch found so far holds, gives the hash of these words; places of any document with such a hash are grouped
   by it. Two documents in a group hold these words alike, and nothing is compared: no word-for-word copy is left out.

Results are merged intervals in words, per document. Null texts and null ids yield nothing; repeated rows of one id are one
document, rows of one id with different texts are documents of their own (the result names the id). Copies within a single document
alone are not reported.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import _powers, bitmap, flat, forget, mix, pick, release, settle, shingles, slices, store, wanted_texts, words

WIDTH, WORDS, HASHES, ENOUGH, NEXT = 5, 50, 6, 2, 4
LEAST = WORDS - WIDTH + 1
FILTER_BITS = 1 << 26


def shingles_by_row(body: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes of the rows one after another, and row offsets into them; none crosses rows."""
    code, _, _, rows = words(body, ends)
    n = np.maximum(np.diff(rows) - WIDTH + 1, 0)
    first = np.concatenate([[0], np.cumsum(n)])
    if not first[-1]:
        return np.zeros(0, np.uint64), first
    at = np.repeat(rows[:-1] - first[:-1], n) + np.arange(first[-1])
    return shingles(code, WIDTH)[at], first


def minima(value: np.ndarray, first: np.ndarray, seed: int, least: int = LEAST) -> tuple[np.ndarray, ...]:
    """(row, place, least hash) of every stretch of ``least`` shingles inside a row, by its first shingle, and the hashes of all shingles."""
    n = len(value)
    count = np.maximum(np.diff(first) - least + 1, 0)
    h = mix(value, 1000 + seed)
    if not count.sum():
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64), h
    wide = -(-n // least) * least
    padded = np.full(wide, np.uint64(0xFFFFFFFFFFFFFFFF))
    padded[:n] = h
    grid = padded.reshape(-1, least)
    ahead = np.minimum.accumulate(grid, axis=1).reshape(-1)
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    row = np.repeat(np.arange(len(count)), count)
    start = np.repeat(first[:-1] - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
    low = np.minimum(behind[start], ahead[start + least - 1])
    return row, start, low, h


def marked(marks: np.ndarray, key: np.ndarray) -> np.ndarray:
    spot = (key >> np.uint64(38)).astype(np.int64)
    return (marks[spot >> 3] >> (spot & 7).astype(np.uint8)) & 1 == 1


def copied(value: np.ndarray, first: np.ndarray, marks: np.ndarray) -> tuple[np.ndarray, ...]:
    """(row, place in shingles of the row, hash of the ``LEAST`` shingles there) where the keys of all hash functions are marked."""
    on = None
    for f in range(HASHES):
        row, start, low, _ = minima(value, first, f)
        if on is not None:
            row, start, low = row[on], start[on], low[on]
        good = np.flatnonzero(marked(marks, window_key(low, f)))
        on = good if on is None else on[good]
    row, start = row[good], start[good]
    up, down = _powers(len(value))
    total = np.zeros(len(value) + 1, np.uint64)
    np.cumsum(value * up, out=total[1:])
    return row, start - first[row], mix((total[start + LEAST] - total[start]) * down[start])


def compact_windows(value: np.ndarray, first: np.ndarray, seed: int, least: int = LEAST) -> tuple[np.ndarray, ...]:
    """(row, key, centre, left, right) of the compact windows of all rows, places in shingles of the row.

    Ends reach no further than ``least - 1`` from the centre: longer stretches contain one so clipped.
    """
    row, start, low, h = minima(value, first, seed, least)
    if not len(row):
        return tuple(np.zeros(0, t) for t in (np.int64, np.uint64, np.int64, np.int64, np.int64))
    new = np.ones(len(low), bool)
    new[1:] = (low[1:] != low[:-1]) | (row[1:] != row[:-1])
    begin = np.flatnonzero(new)
    final = np.append(begin[1:], len(low)) - 1
    centre = np.empty(len(begin), np.int64)
    for a in range(0, len(begin), 4096):
        b = begin[a : a + 4096]
        centre[a : a + 4096] = (h[start[b][:, None] + np.arange(least)] == low[b][:, None]).argmax(1)
    base = first[row[begin]]
    left, right = start[begin] - base, start[final] - base + least - 1
    return row[begin], window_key(low[begin], seed), centre + left, left, right


def window_key(low: np.ndarray, seed: int) -> np.ndarray:
    """The hash function is in the last three bits."""
    return (mix(low, seed) & ~np.uint64(7)) | np.uint64(seed)


def _windows(docs: DataFrame, bits=None) -> DataFrame:
    """(key, doc) of all windows; with a broadcast bitmap (key, doc, at) of those whose key is marked there.

    ``at``: the centre's place, and how far the window reaches before and behind it, in one number."""
    names = ["key", "doc"] if bits is None else ["key", "doc", "at"]

    def run(batches):
        marks = bits.value if bits is not None else None
        for batch in batches:
            for a, b in slices(batch.column(1)):
                ids = batch.column(0).slice(a, b - a).to_numpy(zero_copy_only=False).astype(np.int64)
                value, first = shingles_by_row(*flat(batch.column(1).slice(a, b - a)))
                for f in range(HASHES):
                    row, key, c, left, right = compact_windows(value, first, f)
                    if marks is not None:
                        on = marked(marks, key)
                        row, key, at = row[on], key[on], (c[on] << 16) | ((c - left)[on] << 8) | (right - c)[on]
                    if len(row):
                        out = [pa.array(key.view(np.int64)), pa.array(ids[row])]
                        yield pa.record_batch(out if marks is None else [*out, pa.array(at)], names=names)

    return docs.mapInArrow(run, ", ".join(f"{n} long" for n in names))


def place(at: str):
    return F.shiftright(at, 16)


def function_bit(key):
    """The hash function of a key, as one bit."""
    return F.call_function("shiftleft", F.lit(1), key.bitwiseAND(7).cast("int"))


def _pairs(members: DataFrame) -> DataFrame:
    """(a, b, seeds): documents and the least document of a key they share, with the places of keys where functions agree on overlapping intervals.

    ``members(key, doc, at, f)``: ``f`` is the set of functions a key stands for, as bits."""
    homes = members.groupBy("key").agg(F.min(F.struct("doc", "at")).alias("lo"), F.max("doc").alias("hi")).where("lo.doc < hi")
    linked = members.join(homes, "key").where("doc != lo.doc").select(F.col("doc").alias("a"), F.col("lo.doc").alias("b"), "f", place("at").alias("c"), place("lo.at").alias("d"), (place("at") - F.expr("shiftright(at, 8) & 255")).alias("left"), (place("at") + F.expr("at & 255")).alias("right"))
    order = Window.partitionBy("a", "b").orderBy("left", "right", "d")
    reach = F.max("right").over(order.rowsBetween(Window.unboundedPreceding, -1))
    linked = linked.withColumn("new", F.coalesce((F.col("left") > reach).cast("int"), F.lit(1)))
    linked = linked.withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    agree = linked.groupBy("a", "b", "run").agg(F.bit_count(F.bit_or("f")).alias("agree"), F.collect_set(F.struct("c", "d")).alias("seeds")).where(F.col("agree") >= ENOUGH)
    return agree.groupBy("a", "b").agg(F.flatten(F.collect_list("seeds")).alias("seeds"))


def _compared(base: DataFrame, pairs: DataFrame) -> DataFrame:
    """(doc, start, end, other) of the passages that the pairs' texts have in common."""
    wanted = pairs.select(F.explode(F.array("a", "b")).alias("key")).distinct()
    texts = settle(wanted_texts(base.select(F.col("doc").alias("key"), "text"), wanted)).withColumnRenamed("key", "doc")
    sided = pairs.join(texts.select(F.col("doc").alias("a"), F.col("text").alias("text_a")), "a").join(texts.select(F.col("doc").alias("b"), F.col("text").alias("text_b")), "b")
    return settle(_compare(sided).groupBy("doc", "start", "end").agg(F.min("other").alias("other")))


def _open_pairs(members: DataFrame, found: DataFrame) -> DataFrame:
    """As ``members``, for windows whose centre no passage found holds: keyed by two windows of different functions that overlap by a passage's length."""
    held = _merged(found).select(F.col("doc").alias("held"), "start", "end")
    inside = (F.col("doc") == F.col("held")) & (place("at") >= F.col("start")) & (place("at") + WIDTH <= F.col("end"))
    rest = members.join(held, inside, "left_anti")
    order = Window.partitionBy("doc").orderBy("at", "key")
    options = []
    for k in range(1, NEXT + 1):
        key, at = F.lead("key", k).over(order), F.lead("at", k).over(order)
        left = F.greatest(place("at") - F.expr("shiftright(at, 8) & 255"), F.shiftright(at, 16) - F.shiftright(at, 8).bitwiseAND(255))
        right = F.least(place("at") + F.expr("at & 255"), F.shiftright(at, 16) + at.bitwiseAND(255))
        both = (F.col("key").bitwiseAND(7) != key.bitwiseAND(7)) & (right - left + 1 >= LEAST)
        options.append(F.when(both, F.struct(F.xxhash64("key", key).alias("key"), F.col("f").bitwiseOR(function_bit(key)).alias("f"))))
    pairs = rest.select("doc", "at", F.array_compact(F.array(*options)).alias("p")).select("doc", "at", F.explode("p").alias("p"))
    return pairs.select("p.key", "doc", "at", "p.f")


def longest(score: np.ndarray, i: int) -> tuple[int, int]:
    """First and last place of the longest stretch that holds ``i``, agrees at both ends and has no negative sum. ``i`` has to agree."""
    total = np.concatenate([[0], np.cumsum(score)])
    after = np.where(score[i:] > 0, total[i + 1 :], -4 * len(total))
    ahead = np.maximum.accumulate(after[::-1])[::-1]  # the greatest sum from each later end on
    stop = i + np.searchsorted(-ahead, -total[: i + 1], side="right")
    start = int(np.where((score[: i + 1] > 0) & (stop > i), stop - np.arange(i + 1), 0).argmax())
    return start, int(stop[start]) - 1


def stretches(a: np.ndarray, b: np.ndarray, seeds: list[tuple[int, int]]) -> list[tuple[int, int, int, int]]:
    """(start, end, start in b, end in b), in words: stretches of two shingle sequences along the seeds' diagonals: the one of best
    score, where a shingle that differs costs four that agree, and the longest one in which four of five shingles agree."""
    out: list[tuple[int, int, int]] = []
    done: dict[int, list[tuple[int, int]]] = {}
    for i, j in sorted(seeds):
        d = j - i
        if any(s <= i <= e for s, e in done.get(d, ())):
            continue
        lo, hi = max(0, -d), min(len(a), len(b) - d)
        if not lo <= i < hi:
            continue
        score = np.where(a[lo:hi] == b[lo + d : hi + d], 1, -4)
        if score[i - lo] < 0:
            continue
        up = np.cumsum(score[i - lo :])
        back = np.cumsum(score[i - lo :: -1])
        end, start = i + int(up.argmax()), i - int(back.argmax())
        done.setdefault(d, []).append((start, end))
        out.append((start, end + WIDTH, d))
        start, end = longest(score, i - lo)
        out.append((start + lo, end + lo + WIDTH, d))
    out.sort()
    merged: list[list[int]] = []
    for s, e, d in out:
        # Two stretches on neighbouring diagonals, one soon after the other, are one passage with an insertion between.
        if merged and abs(d - merged[-1][4]) <= 10 and s - merged[-1][1] <= 10:
            m = merged[-1]
            m[1], m[3], m[4] = max(m[1], e), max(m[3], e + d), d
        else:
            merged.append([s, e, s + d, e + d, d])
    return [(s, e, x, y) for s, e, x, y, _ in merged if min(e - s, y - x) >= WORDS]


def _compare(pairs: DataFrame) -> DataFrame:
    """(doc, start, end, other) for both sides of the rows of ``pairs(a, b, seeds, text_a, text_b)``."""
    names = ["doc", "start", "end", "other"]

    def run(batches):
        for batch in batches:
            for x, y in slices(batch.column(3), 1 << 18, 32):
                part = batch.slice(x, y - x)
                sa, fa = shingles_by_row(*flat(part.column(3)))
                sb, fb = shingles_by_row(*flat(part.column(4)))
                ida, idb, seeds = part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(2).to_pylist()
                rows = []
                for i in range(y - x):
                    got = stretches(sa[fa[i] : fa[i + 1]], sb[fb[i] : fb[i + 1]], [(s["c"], s["d"]) for s in seeds[i]])
                    for s, e, u, v in got:
                        rows += [(ida[i], s, e, idb[i]), (idb[i], u, v, ida[i])]
                if rows:
                    yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=names)

    return pairs.select("a", "b", "seeds", "text_a", "text_b").mapInArrow(run, "doc long, start long, end long, other long")


def _merged(found: DataFrame) -> DataFrame:
    """(doc, start, end, other_id) of the runs of overlapping rows of ``found(doc, start, end, other)``."""
    order = Window.partitionBy("doc").orderBy("start", "end")
    before = F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1))
    rows = found.withColumn("new", F.coalesce((F.col("start") > before).cast("int"), F.lit(1)))
    runs = rows.withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("doc", "run").agg(F.min("start").alias("start"), F.max("end").alias("end"), F.min("other").alias("other_id")).drop("run")


def _copies(base: DataFrame, marks, found: DataFrame) -> DataFrame | None:
    """(doc, start, end, other) of ``WORDS`` words that another document has word for word, as far as ``found`` does not hold them in one of the documents."""
    spark = base.sparkSession

    def runs(batches):
        for batch in batches:
            for a, b in slices(batch.column(1)):
                ids = batch.column(0).slice(a, b - a).to_numpy(zero_copy_only=False).astype(np.int64)
                row, at, _ = copied(*shingles_by_row(*flat(batch.column(1).slice(a, b - a))), marks.value)
                if len(row):
                    new = np.ones(len(row), bool)
                    new[1:] = (row[1:] != row[:-1]) | (at[1:] != at[:-1] + 1)
                    begin = np.flatnonzero(new)
                    yield pa.record_batch([pa.array(ids[row[begin]]), pa.array(at[begin]), pa.array(at[np.append(begin[1:], len(row)) - 1])], names=["doc", "first", "last"])

    def bare(frames):
        for f in frames:
            out = []
            for doc, first, last, held in zip(f["doc"], f["first"], f["last"], f["held"], strict=True):
                at = np.arange(first, last + 1)
                if held is not None and len(held):
                    starts, ends = np.array([x["start"] for x in held]), np.array([x["end"] for x in held])
                    k = np.searchsorted(starts, at, side="right") - 1
                    at = at[(k < 0) | (ends[k] < at + WORDS)]
                if len(at):
                    out.append((doc, at.tolist()))
            if out:
                yield pd.DataFrame(out, columns=["doc", "at"])

    held = _merged(found).groupBy("doc").agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias("held"))
    places = settle(base.select("doc", "text").mapInArrow(runs, "doc long, first long, last long"))
    bared = settle(places.join(held, "doc", "left").mapInPandas(bare, "doc long, at array<long>"))
    if bared.isEmpty():
        return None
    at = bared.groupBy(F.col("doc").alias("key")).agg(F.flatten(F.collect_set("at")).alias("at"))
    texts = wanted_texts(base.select(F.col("doc").alias("key"), "text"), at.select("key"))

    def spots(batches):
        for batch in batches:
            for a, b in slices(batch.column(0)):
                row, where, key = copied(*shingles_by_row(*flat(batch.column(0).slice(a, b - a))), marks.value)
                for i, wanted in enumerate(batch.column(1).slice(a, b - a).to_pylist()):
                    mine = key[(row == i) & np.isin(where, wanted)]
                    if len(mine):
                        yield pa.record_batch([pa.array((mine >> np.uint64(38)).astype(np.int64))], names=["spot"])

    wanted = spark.sparkContext.broadcast(bitmap(texts.join(at, "key").select("text", "at").mapInArrow(spots, "spot long"), FILTER_BITS))

    def hit(batches):
        for batch in batches:
            for a, b in slices(batch.column(1)):
                ids = batch.column(0).slice(a, b - a).to_numpy(zero_copy_only=False).astype(np.int64)
                row, where, key = copied(*shingles_by_row(*flat(batch.column(1).slice(a, b - a))), marks.value)
                on = marked(wanted.value, key)
                if on.any():
                    yield pa.record_batch([pa.array(key[on].view(np.int64)), pa.array(ids[row[on]]), pa.array(where[on])], names=["key", "doc", "start"])

    hits = settle(base.select("doc", "text").mapInArrow(hit, "key long, doc long, start long"))
    groups = hits.groupBy("key").agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).where("lo < hi")
    return hits.join(groups, "key").select("doc", "start", (F.col("start") + WORDS).alias("end"), F.when(F.col("doc") == F.col("lo"), F.col("hi")).otherwise(F.col("lo")).alias("other"))


def numbered(docs: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """(doc, text) of the rows with id and text, and (doc, doc_id) where the two differ: texts of an id that has several get numbers of their own."""
    base = pick(docs, "doc_id", "text").where("doc_id is not null and text is not null").withColumn("doc_id", F.col("doc_id").cast("long"))
    mark = F.xxhash64("text")
    several = settle(base.select("doc_id", mark.alias("h")).groupBy("doc_id").agg(F.min("h").alias("x"), F.max("h").alias("y")).where("x != y").select("doc_id", F.lit(True).alias("several")))
    if several.isEmpty():
        return base.select(F.col("doc_id").alias("doc"), "text"), None
    own = base.join(several, "doc_id", "left").select("doc_id", F.when(F.col("several"), F.xxhash64("doc_id", "text", F.lit(1))).otherwise(F.col("doc_id")).alias("doc"), "text")
    return own.select("doc", "text"), own.where("doc != doc_id").select("doc", "doc_id").distinct()


def repeated_passages(docs: DataFrame) -> DataFrame:
    """doc_id, start, end (words, end exclusive), other_id: merged stretches that a different document has as well, and the least such document found."""
    base, names = numbered(docs)
    spark = docs.sparkSession
    shared = _windows(base).groupBy("key").agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).where("lo < hi")
    marks = spark.sparkContext.broadcast(bitmap(shared.select(F.shiftrightunsigned("key", 38).alias("spot")), FILTER_BITS))
    del shared
    release(spark)
    members, members_at = store(_windows(base, marks))
    members = members.withColumn("f", function_bit(F.col("key")))
    pairs = settle(_pairs(members))
    release(spark)
    found = _compared(base, pairs)
    release(spark)
    rest = settle(_pairs(_open_pairs(members, found)))
    forget(spark, members_at)
    del members
    release(spark)
    if not rest.isEmpty():
        found = settle(found.union(_compared(base, rest.join(pairs.select("a", "b"), ["a", "b"], "left_anti"))))
    del pairs, rest
    release(spark)
    more = _copies(base, marks, found)
    out = _merged(found if more is None else found.union(more)).select(F.col("doc").alias("doc_id"), "start", "end", "other_id")
    if names is None:
        return out
    named = out.join(names.select(F.col("doc").alias("doc_id"), F.col("doc_id").alias("own")), "doc_id", "left").join(names.select(F.col("doc").alias("other_id"), F.col("doc_id").alias("other")), "other_id", "left")
    return named.select(F.coalesce("own", "doc_id").alias("doc_id"), "start", "end", F.coalesce("other", "other_id").alias("other_id"))


def op6_repeated_passages(spark, sf_dir: str) -> DataFrame:
    """Query: repeated passages of all documents."""
    return repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))
