"""Token counts that follow edits.

A document is kept as a segment tree: leaves hold runs of pre-tokens (their lengths and token counts), inner nodes hold the sums
of pre-tokens, characters and tokens below them. An edit replaces a range of characters: the tree finds the
leaf, splitting starts again two pre-tokens before the edit (a pre-token's end may hang on the character after it),
and goes on until a boundary of the new text falls on an old one. Only what lies between is encoded again, and only the
sums above touched leaves change.

Byte-pair merges never cross pre-tokens, so the sum over pre-tokens is the count of the whole text. The vocabulary
file's path is a parameter; each worker remembers the counts of pre-tokens it has met.

Nulls: a null text has no tokens, and edits on it are ignored. Edits are (start, end, replacement) in characters of the text
before any of them; they must not overlap: an edit that begins before the end of the one before it is left out, and ends beyond the text
are cut to it. Repeated rows are counted one by one.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pick, slices

LEAF, BACK = 64, 2


def default_tokenizer() -> str:
    from blockfill import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


class Counter:
    """Token counts of pre-tokens."""

    def __init__(self, path: str, most: int = 1_000_000):
        from blockfill import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        self.encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.known: dict[str, int] = {}
        self.most = most

    def split(self, text: str) -> list[str]:
        return self.pattern.findall(text)

    def counts(self, pieces: list[str]) -> list[int]:
        known = self.known
        out = list(map(known.get, pieces))
        if None in out:
            if len(known) > self.most:
                known.clear()
                out = [None] * len(pieces)
            for p in {p for p, n in zip(pieces, out, strict=True) if n is None}:
                known[p] = len(self.encoding.encode_ordinary(p))
            out = list(map(known.__getitem__, pieces))
        return out


_COUNTERS: dict[str, Counter] = {}


def counter(path: str) -> Counter:
    return _COUNTERS.get(path) or _COUNTERS.setdefault(path, Counter(path))


class TokenTree:
    """Leaves of pre-tokens under sums of (pre-tokens, characters, tokens)."""

    def __init__(self, lengths: list[int], counts: list[int]):
        self.leaves = [(lengths[a : a + LEAF], counts[a : a + LEAF]) for a in range(0, len(lengths), LEAF)] or [([], [])]
        self.width = 1 << (len(self.leaves) - 1).bit_length() if len(self.leaves) > 1 else 1
        self.sums = [(0, 0, 0)] * (2 * self.width)
        for i, leaf in enumerate(self.leaves):
            self.sums[self.width + i] = self._of(leaf)
        for k in range(self.width - 1, 0, -1):
            self.sums[k] = self._add(2 * k)

    @staticmethod
    def _of(leaf):
        return len(leaf[0]), sum(leaf[0]), sum(leaf[1])

    def _add(self, k):
        a, b = self.sums[k], self.sums[k + 1]
        return a[0] + b[0], a[1] + b[1], a[2] + b[2]

    @property
    def tokens(self) -> int:
        return self.sums[1][2]

    @property
    def pieces(self) -> int:
        return self.sums[1][0]

    def _descend(self, amount: int, which: int) -> tuple[int, list[int]]:
        """The leaf in which the running sum passes ``amount``, and the sums before it."""
        k, before = 1, [0, 0, 0]
        while k < self.width:
            k *= 2
            left = self.sums[k]
            if before[which] + left[which] <= amount:
                before = [x + y for x, y in zip(before, left, strict=True)]
                k += 1
        return min(k - self.width, len(self.leaves) - 1), before

    def piece_at(self, char: int) -> tuple[int, int]:
        """Index of the pre-token that holds character ``char`` (or of the end) and its start."""
        if char >= self.sums[1][1]:
            return self.pieces, self.sums[1][1]
        leaf, before = self._descend(char, 1)
        i, at = before[0], before[1]
        for n in self.leaves[leaf][0]:
            if at + n > char:
                break
            i, at = i + 1, at + n
        return i, at

    def start_of(self, piece: int) -> int:
        if piece >= self.pieces:
            return self.sums[1][1]
        leaf, before = self._descend(piece, 0)
        return before[1] + sum(self.leaves[leaf][0][: piece - before[0]])

    def lengths_from(self, piece: int):
        leaf, before = self._descend(piece, 0)
        skip = piece - before[0]
        for lengths, _ in self.leaves[leaf:]:
            yield from lengths[skip:]
            skip = 0

    def replace(self, first: int, stop: int, lengths: list[int], counts: list[int]) -> None:
        """Pre-tokens ``first`` to ``stop`` become the given ones, in the leaf of ``first``."""
        leaf, before = self._descend(min(first, max(self.pieces - 1, 0)), 0)
        a, left = first - before[0], stop - first
        while True:
            ls, cs = self.leaves[leaf]
            b = min(len(ls), a + left)
            left -= b - a
            ls[a:b], cs[a:b] = lengths, counts
            lengths, counts = [], []
            k = self.width + leaf
            self.sums[k] = self._of(self.leaves[leaf])
            while k > 1:
                k //= 2
                self.sums[k] = self._add(2 * k)
            if not left:
                return
            leaf, a = leaf + 1, 0


def edit(tree: TokenTree, text: str, start: int, end: int, new: str, words: Counter) -> tuple[str, int]:
    """Applies one edit; returns the new text and the number of pre-tokens encoded again."""
    shift = len(new) - (end - start)
    after = text[:start] + new + text[end:]
    first = max(tree.piece_at(max(start - 1, 0))[0] - BACK, 0)
    begin = tree.start_of(first)
    # Old boundaries from the edit's end on, in places of the new text.
    stop, at = tree.piece_at(end)
    rest = tree.lengths_from(stop) if stop < tree.pieces else iter(())
    if at < end:
        at += next(rest)
        stop += 1
    fresh: list[str] = []
    place = begin
    for m in words.pattern.finditer(after, begin):
        while at + shift < place and stop < tree.pieces:
            at += next(rest)
            stop += 1
        if place >= start + len(new) and at + shift == place and at >= end:
            break
        fresh.append(m.group())
        place = m.end()
    else:
        stop = tree.pieces
    tree.replace(first, stop, [len(p) for p in fresh], words.counts(fresh))
    return after, len(fresh)


def in_order(edits, length: int):
    """Valid, sorted edits without overlaps."""
    out, last = [], 0
    for s, e, r in sorted((max(0, s), min(e, length), r or "") for s, e, r in edits):
        if s >= last and e >= s:
            out.append((s, e, r))
            last = e
    return out


def recount(text: str, edits, words: Counter, stored: tuple[list[int], list[int]] | None = None) -> tuple[int, int, int, int, int]:
    """Tokens before, edits, tokens after, pre-tokens encoded again, pre-tokens before."""
    if stored is None:
        pieces = words.split(text)
        stored = list(map(len, pieces)), words.counts(pieces)
    lengths, counts = stored
    before, edits = sum(counts), in_order(edits, len(text))
    if not edits:
        return before, 0, before, 0, len(lengths)
    n, again, tree = len(lengths), 0, TokenTree(list(lengths), list(counts))
    for s, e, r in reversed(edits):
        text, k = edit(tree, text, s, e, r, words)
        again += k
    return before, len(edits), tree.tokens, again, n


RESULT = "doc_id long, n_tokens long, n_edits long, n_tokens_edited long, n_reencoded long, n_pretokens long"


def trees(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """The stored form of every document's tree: doc_id, text, lengths and counts of pre-tokens."""
    path = tokenizer or default_tokenizer()

    def run(batches):
        words = counter(path)
        for batch in batches:
            for a, b in slices(batch.column(1), 1 << 20, 256):
                part = batch.slice(a, b - a)
                split = [words.split(t or "") for t in part.column(1).to_pylist()]
                lists = [pa.array([list(map(len, p)) for p in split], pa.list_(pa.int32())), pa.array([words.counts(p) for p in split], pa.list_(pa.int32()))]
                yield pa.record_batch([part.column(0).cast(pa.int64()), part.column(1), *lists], names=["doc_id", "text", "lengths", "counts"])

    return pick(docs, "doc_id", "text").mapInArrow(run, "doc_id long, text string, lengths array<int>, counts array<int>")


def edited(stored: DataFrame, edits: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """Counts after ``edits(doc_id, start, end, replacement)`` on stored trees; documents without edits are returned too."""
    path = tokenizer or default_tokenizer()
    listed = pick(edits, "doc_id", "start", "end", "replacement").groupBy("doc_id").agg(F.collect_list(F.struct("start", "end", "replacement")).alias("edits"))
    joined = stored.join(listed, "doc_id", "left").select("doc_id", "text", "lengths", "counts", "edits")

    def run(batches):
        words = counter(path)
        for batch in batches:
            rows = []
            for doc, text, lengths, counts, changes in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                changes = [(x["start"], x["end"], x["replacement"]) for x in changes or ()] if text is not None else []
                rows.append((doc, *recount(text or "", changes, words, (lengths, counts))))
            if rows:
                yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=[x.split()[0] for x in RESULT.split(", ")])

    return joined.mapInArrow(run, RESULT)


EMAIL = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")


def cleaning_edits(text: str) -> list[tuple[int, int, str]]:
    """Lines that repeat an earlier line of the text go, with their line end; addresses are masked elsewhere."""
    out, seen, at = [], set(), 0
    for line in text.split("\n"):
        stop = min(at + len(line) + 1, len(text))
        if line in seen and line.strip():
            out.append((at, stop, ""))
        elif "@" in line:
            out += [(at + m.start(), at + m.end(), "[EMAIL]") for m in EMAIL.finditer(line)]
        seen.add(line)
        at = stop
    return out


def count_through(docs: DataFrame, edits_of: Callable[[str], list[tuple[int, int, str]]], tokenizer: str | None = None) -> DataFrame:
    """Counts before and after the edits that ``edits_of`` derives from each text, in one pass."""
    path = tokenizer or default_tokenizer()

    def run(batches):
        words = counter(path)
        for batch in batches:
            for a, b in slices(batch.column(1), 1 << 20, 256):
                ids, texts = batch.column(0).slice(a, b - a).to_pylist(), batch.column(1).slice(a, b - a).to_pylist()
                rows = [(i, *recount(t or "", edits_of(t or ""), words)) for i, t in zip(ids, texts, strict=True)]
                yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=[x.split()[0] for x in RESULT.split(", ")])

    return pick(docs, "doc_id", "text").mapInArrow(run, RESULT)


def op3_token_counts(spark, sf_dir: str) -> DataFrame:
    """Query: tokens of every document before and after its cleaning edits."""
    return count_through(spark.read.parquet(f"{sf_dir}/documents.parquet"), cleaning_edits)
