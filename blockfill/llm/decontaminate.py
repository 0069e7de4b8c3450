"""Benchmark decontamination by the q-gram lemma.

Every benchmark item is covered by overlapping windows of ``WINDOW`` characters with ``EDITS`` edits, and, for excerpts, by windows of
``EXCERPT`` characters at every ``CLOSE`` with edits in proportion: an exact excerpt of ``EXCERPT + CLOSE - 1`` characters is found wherever
it begins. A document region holds a window within ``EDITS`` edits only if, in one band of neighbouring diagonals (place in the text minus place in the window), they
share at least ``WINDOW - Q + 1 - Q * EDITS`` q-grams. Steps, each of which can only let too much through:

1. mark the places whose q-gram occurs in some item; keep stretches as long as a region in which enough places are marked,
   judged for windows of like length apart, and every place marked by a window that needs fewer than ``SPARSE``;
2. join the marked places with the items' places and count by window and band, bands overlapping by half;
3. align text and window inside the band (all candidates at once) and keep those within ``EDITS``.

Items shorter than a window are one window with edits in proportion; those under ``SHORTEST`` characters cannot be told from chance and
are left out. ``Q`` is at most ``WINDOW / EDITS / 2``, so that every window has to share one q-gram at least, however short it is.
Case is folded (ASCII, Latin-1) and all white space is a space; both keep places.

The items' q-grams are broadcast in blocks of at most ``BLOCK_CHARS`` characters, so what is broadcast has a fixed
bound whatever the benchmark's size; each block is a pass over all documents.

Nulls: null or empty texts and items match nothing; rows of the same doc_id are judged one by one; empty tables give empty results.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _powers, flat, mix, pick, slices

Q, WINDOW, STEP, EDITS = 8, 96, 48, 6
EXCERPT, CLOSE = 48, 8
SHORTEST, SPARSE = 10, 9
BLOCK_CHARS = 2_000_000
TABLE_BITS = 22


def characters(body: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Folded codes of the characters of ``flat`` rows, and row offsets in characters."""
    b = body.astype(np.uint32)
    upper = (body >= 65) & (body <= 90)
    b[upper] += 32
    b[(body >= 9) & (body <= 13)] = 32
    head = (body & 0xC0) != 0x80
    if head.all():
        return b, ends
    folded = np.flatnonzero((body[1:] >= 0x80) & (body[1:] <= 0x9E) & (body[1:] != 0x97) & (body[:-1] == 0xC3)) + 1
    b[folded] += 32
    place = np.flatnonzero(head)
    code = b[place].copy()
    padded = np.concatenate([b, np.zeros(3, np.uint32)])
    follow = np.concatenate([~head, np.zeros(3, bool)])
    more = np.ones(len(place), bool)
    for k in (1, 2, 3):
        more &= follow[place + k]
        code += np.where(more, padded[place + k] << np.uint32(8 * k), 0).astype(np.uint32)
    return code, np.searchsorted(place, ends)


def grams(code: np.ndarray, q: int = Q) -> np.ndarray:
    """A 64-bit hash of each q characters in a row."""
    if len(code) < q:
        return np.zeros(0, np.uint64)
    up, down = _powers(len(code))
    total = np.zeros(len(code) + 1, np.uint64)
    np.cumsum((code.astype(np.uint64) + np.uint64(1)) * up, out=total[1:])
    return mix((total[q:] - total[:-q]) * down[: len(code) - q + 1])


class Index:
    """Windows of a block of items and the places of their q-grams."""

    def __init__(self, items: list[tuple[int, str]]):
        texts = pa.array([t for _, t in items], pa.large_string())
        code, rows = characters(*flat(texts))
        starts, owner, sizes = [], [], []
        for i in range(len(items)):
            n = int(rows[i + 1] - rows[i])
            if n < SHORTEST:
                continue
            at = [0] if n <= WINDOW else [*range(0, n - WINDOW, STEP), n - WINDOW]
            short = [*range(0, n - EXCERPT, CLOSE), n - EXCERPT] if n > EXCERPT else []
            starts += [int(rows[i]) + a for a in at + short]
            owner += [i] * len(at + short)
            sizes += [min(n, WINDOW)] * len(at) + [EXCERPT] * len(short)
        self.item = np.array([items[i][0] for i in owner], np.int64)
        self.size = np.array(sizes, np.int64)
        self.edits = self.size * EDITS // WINDOW
        self.need = self.size - Q + 1 - Q * self.edits
        self.codes = np.zeros((len(starts), WINDOW), np.uint32)
        hashes, windows, places = [], [], []
        for w, (a, n) in enumerate(zip(starts, sizes, strict=True)):
            self.codes[w, :n] = code[a : a + n]
            g = grams(code[a : a + n])
            hashes.append(g)
            windows.append(np.full(len(g), w))
            places.append(np.arange(len(g)))
        if hashes:
            h, w, p = np.concatenate(hashes), np.concatenate(windows), np.concatenate(places)
        else:
            h, w, p = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        order = np.argsort(h, kind="stable")
        self.window, self.place = w[order].astype(np.int32), p[order].astype(np.int16)
        self.hash, self.first = np.unique(h[order], return_index=True)
        self.first = np.append(self.first, len(h))
        self.table, self.always = np.zeros(1 << TABLE_BITS, bool), np.zeros(1 << TABLE_BITS, bool)
        self.table[(self.hash >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] = True
        sparse = self.need < SPARSE
        self.always[(h[sparse[w]] >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] = True
        # By edits allowed: the least demand of a window and the most characters of a region.
        self.demands = []
        for e in np.unique(self.edits[~sparse]):
            alike = ~sparse & (self.edits == e)
            self.demands.append((int(self.need[alike].min()), int(self.size[alike].max() + e)))

    def search(self, body: np.ndarray, ends: np.ndarray) -> list[tuple[int, int, int, int, int]]:
        """(row, window, start, end, edits), places in characters of the row."""
        if not len(self.hash):
            return []
        code, rows = characters(body, ends)
        g = grams(code)
        if not len(g):
            return []
        marked = self.table[(g >> np.uint64(64 - TABLE_BITS)).astype(np.int64)]
        at = np.flatnonzero(marked)
        near = self.always[(g[at] >> np.uint64(64 - TABLE_BITS)).astype(np.int64)]
        for least, span in self.demands:
            if len(at) < least:
                continue
            ok = np.flatnonzero(at[least - 1 :] - at[: len(at) - least + 1] <= span)
            edge = np.zeros(len(at) + 1, np.int64)
            np.add.at(edge, ok, 1)
            np.add.at(edge, ok + least, -1)
            near |= np.cumsum(edge[:-1]) > 0
        at = at[near]
        place = np.searchsorted(self.hash, g[at])
        place[place == len(self.hash)] = 0
        at, place = at[self.hash[place] == g[at]], place[self.hash[place] == g[at]]
        row = np.searchsorted(rows, at, side="right") - 1
        inside = at + Q <= rows[row + 1]
        at, place, row = at[inside], place[inside], row[inside]
        if not len(at):
            return []
        many = self.first[place + 1] - self.first[place]
        which = np.repeat(self.first[place] - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(many.sum())
        window, shift = self.window[which].astype(np.int64), np.repeat(at, many) - self.place[which]
        # Bands of 2 * (EDITS + 1) diagonals, each half shared with the next.
        half = (shift + WINDOW) // (EDITS + 1)
        span_of = int(len(code) + 2 * WINDOW) // (EDITS + 1) + 3
        key = np.concatenate([window * span_of + half, window * span_of + half + 1])
        key, count = np.unique(key, return_counts=True)
        window, band = key // span_of, key % span_of
        keep = count >= self.need[window]
        window, low = window[keep], (band[keep] - 1) * (EDITS + 1) - WINDOW
        found = self.align(code, rows, window, low)
        out = []
        for w, start, end, edits in found:
            r = int(np.searchsorted(rows, min(max(start, 0), len(code) - 1), side="right")) - 1
            mid = (max(start, 0) + end) // 2
            r = int(np.searchsorted(rows, mid, side="right")) - 1
            out.append((r, w, max(int(start - rows[r]), 0), int(end - rows[r]), edits))
        return out

    def align(self, code, rows, window, low):
        """Edits of the best place of each window among the diagonals from ``low`` on, by one banded table for all candidates."""
        out = []
        wide = 2 * (EDITS + 1) + 2 * EDITS
        slope = np.arange(wide)
        for a in range(0, len(window), 512):
            w, lo = window[a : a + 512], low[a : a + 512] - EDITS
            # The row of the text that the middle of the band lies in; what is beyond its ends equals nothing.
            mid = np.clip(lo + wide // 2 + self.size[w] // 2, 0, len(code) - 1)
            r = np.searchsorted(rows, mid, side="right") - 1
            first, last = rows[r][:, None], rows[r + 1][:, None]
            cost = np.zeros((len(w), wide), np.int64)
            done = np.full((len(w), wide), 1 << 20, np.int64)
            for i in range(WINDOW):
                place = lo[:, None] + i + slope
                here = np.where((place >= first) & (place < last), code[np.clip(place, 0, len(code) - 1)], 0xFFFFFFFF)
                step = cost + (here != self.codes[w, i][:, None])
                step[:, :-1] = np.minimum(step[:, :-1], cost[:, 1:] + 1)  # a character of the window is left out
                cost = np.minimum.accumulate(step - slope, axis=1) + slope  # characters of the text are left out
                full = self.size[w] == i + 1
                done[full] = cost[full]
            best = done.argmin(1)
            edits = done[np.arange(len(w)), best]
            for k in np.flatnonzero(edits <= self.edits[w]):
                end = int(lo[k] + self.size[w[k]] + best[k])
                out.append((int(w[k]), end - int(self.size[w[k]]), end, int(edits[k])))
        return out


def blocks(benchmark: DataFrame, most: int = BLOCK_CHARS) -> list[list[tuple[int, str]]]:
    """The items in blocks of bounded size, one collected at a time."""
    items = pick(benchmark, "item_id", "text").where(F.length("text") >= SHORTEST)
    total = items.agg(F.sum(F.length("text"))).first()[0] or 0
    n = max(1, -(-total * 2 // most)) if total > most else 1
    for k in range(n):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) if n > 1 else items
        yield sorted(((r.item_id, r.text) for r in part.collect()), key=lambda x: (x[0] is None, x[0] or 0, x[1]))


def leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, start, end, n_windows, edits): per row of ``docs`` and item the stretch that holds windows of it,
    in characters, how many windows were found, and the least edits of one. A start may be off by the edits."""
    base = pick(docs, "doc_id", "text").where("text is not null")
    parts = [_leaks(base, Index(items)) for items in blocks(benchmark)]
    return reduce(DataFrame.union, parts)


def _leaks(base: DataFrame, index: Index) -> DataFrame:
    shared = base.sparkSession.sparkContext.broadcast(index)
    names = ["doc_id", "item_id", "start", "end", "n_windows", "edits"]

    def run(batches):
        lookup = shared.value
        for batch in batches:
            text = batch.column(1)
            for a, b in slices(text):
                best: dict[tuple[int, int], list] = {}
                for row, w, start, end, edits in lookup.search(*flat(text.slice(a, b - a))):
                    item = int(lookup.item[w])
                    x = best.setdefault((row, item), [start, end, set(), edits])
                    x[0], x[1], x[3] = min(x[0], start), max(x[1], end), min(x[3], edits)
                    x[2].add(w)
                if best:
                    ids = batch.column(0)
                    rows = [(ids[a + r].as_py(), item, s, e, len(ws), d) for (r, item), (s, e, ws, d) in sorted(best.items())]
                    yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=names)

    return base.mapInArrow(run, ", ".join(f"{n} long" for n in names))


def clean(docs: DataFrame, benchmark: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """Rows of ``docs`` that hold no window of any item. Every row is judged in place: nothing is joined or shuffled."""
    out = pick(docs, *columns)
    at = columns.index("text")
    for items in blocks(benchmark):
        shared = out.sparkSession.sparkContext.broadcast(Index(items))

        def run(batches, shared=shared):
            for batch in batches:
                text = batch.column(at)
                for a, b in slices(text):
                    good = np.ones(b - a, bool)
                    good[[x[0] for x in shared.value.search(*flat(text.slice(a, b - a)))]] = False
                    yield batch.slice(a, b - a).filter(pa.array(good))

        out = out.mapInArrow(run, out.schema)
    return out


def op4_decontamination(spark, sf_dir: str) -> DataFrame:
    """Query: which documents hold passages of which benchmark items."""
    return leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
