"""Packing of token sequences by the sum-of-squares rule, online.

A document's tokens end with an end mark. What fills whole sequences is cut off; the rest goes, whole, to one of the
partly filled sequences. With ``N[h]`` the number of open sequences at fill level ``h``, it goes to the level
that makes the sum of ``N[h]**2`` over the partly filled levels least (a new sequence counts as level 0); ties go to the fullest. Only the level array and
one stack of open sequences a level are kept.

Each task packs its own rows, so nothing is shuffled. Open sequences are bounded (``MOST_OPEN``): beyond that, and
at the end of a task, the gaps of the fullest are filled by pieces cut from the emptiest. The one sequence that may
stay unfilled at the end is cut at powers of two, whose lengths the format leaves without padding.

Token ids come from a public tokenizer file whose path is a parameter. Words are encoded once and remembered by each worker while they keep coming (``WordEncoder``);
texts with characters beyond Latin letters and ASCII signs, and texts that spell a special token, go
through the tokenizer whole, so ids always equal the tokenizer's own.

Nulls: a null text is empty (its end mark alone); a null id stays null. Repeated rows are packed one by one.
"""

from __future__ import annotations

import re
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.taskcontext import TaskContext

from .common import pick, slices

LENGTH, END_ID, MOST_OPEN = 4096, 2, 512
SHAPE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"

#: Characters that this module splits itself: ASCII, Latin-1 and Latin Extended-A, but for controls and the dotted capital I.
#: Their composed form is their own. Any other text goes through the tokenizer whole.
PLAIN = re.compile("[\\t\\n\\r\\x20-\\x7e\\xa0-\u012f\u0131-\u017f]*")
SPECIAL = re.compile(r"<\|(?:startoftext|endoftext)\|>")
#: How the tokenizer file splits lower-case text, for these characters: letters, an English contraction, one digit, other signs (fixed values).
SPLIT = re.compile(
    "[a-z\\xaa\\xb5\\xba\\xc0-\\xd6\\xd8-\\xf6\\xf8-\u017f]+|'(?:s|t|re|ve|m|ll|d)|[0-9\\xb2\\xb3\\xb9\\xbc-\\xbe]"
    "|[\\x00!-/:-@\\[-`{-~\\xa1-\\xa9\\xab-\\xb1\\xb4\\xb6-\\xb8\\xbb\\xbf\\xd7\\xf7]+"
)
#: Stands between texts that are split together; its code is beyond the vocabulary.
BETWEEN, MARK = "\x00", b"\xff\xff"


def default_tokenizer() -> str:
    from blockfill import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class WordEncoder:
    """ids of whole texts, equal to the tokenizer's, with a bounded memory of words.

    Words and pieces of words are in one dictionary. When it is full it becomes ``old``, the old one goes, and what is found
    in ``old`` moves on: at most twice ``most_words`` and the new words of two calls are kept.
    """

    def __init__(self, path: str, most_words: int = 250_000):
        from tokenizers import Tokenizer

        self.tokenizer, self.most = Tokenizer.from_file(path), most_words
        self.words: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        (self.between_id,) = self.tokenizer.encode(BETWEEN, add_special_tokens=False).ids
        if self.tokenizer.get_vocab_size() > 0xFF00:
            raise ValueError("ids are kept in two bytes")

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        plain = [i for i, t in enumerate(texts) if PLAIN.fullmatch(t) and not SPECIAL.search(t)]
        out: list = [None] * len(texts)
        if plain:
            for i, ids in zip(plain, self._plain([texts[i] for i in plain]), strict=True):
                out[i] = ids
        for i, ids in enumerate(out):
            if ids is None:
                out[i] = np.array(self.tokenizer.encode(texts[i], add_special_tokens=False).ids, "<u4")
        return out

    def _plain(self, texts: list[str]) -> list[np.ndarray]:
        codes = self._codes(" \x00 ".join(texts).lower().split())
        return [np.frombuffer(x, np.uint16).astype("<u4") for x in codes.split(MARK)]

    def _codes(self, words: list[str]) -> bytes:
        """The ids of all words, two bytes each; pieces never cross white space, so words can be remembered whole."""
        if len(self.words) > self.most:
            self.old, self.words = self.words, {}
        known = self.words
        known[BETWEEN] = MARK
        codes = list(map(known.get, words))
        gaps = [i for i, c in enumerate(codes) if c is None]
        if gaps:
            if new := self._not_old({words[i] for i in gaps}):
                # A piece is one piece again when it stands alone, so it is remembered as a word.
                pieces = SPLIT.findall(" \x00 ".join(new))
                unknown = self._not_old({p for p in pieces if p not in known})
                for a in range(0, len(unknown), 4096):
                    part = unknown[a : a + 4096]
                    ids = np.array(self.tokenizer.encode_batch_fast([" \x00 ".join(part)], add_special_tokens=False)[0].ids, np.uint16)
                    ids[ids == self.between_id] = 0xFFFF
                    known.update(zip(part, ids.tobytes().split(MARK), strict=True))
                # No id has a byte pattern that could be read as the mark at an odd place: high bytes are under 0xFF.
                known.update(zip(new, b"".join(map(known.__getitem__, pieces)).split(MARK), strict=True))
            for i in gaps:
                codes[i] = known[words[i]]
        return b"".join(codes)

    def _not_old(self, words: set[str]) -> list[str]:
        """The words that ``old`` lacks as well; the others move on from there."""
        found = {w: c for w in words if (c := self.old.get(w)) is not None}
        self.words.update(found)
        return [w for w in words if w not in found]


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    return _ENCODERS.get(path) or _ENCODERS.setdefault(path, WordEncoder(path))


class Piece:
    __slots__ = ("doc", "start", "ids", "of")

    def __init__(self, doc, start, ids, of):
        self.doc, self.start, self.ids, self.of = doc, start, ids, of

    def cut(self, n: int) -> tuple[Piece, Piece]:
        return Piece(self.doc, self.start, self.ids[:n], self.of), Piece(self.doc, self.start + n, self.ids[n:], self.of)


class Packer:
    """Online packing of one task's documents; ``rows`` gathers finished pieces."""

    def __init__(self, first_id: int = 0, length: int = LENGTH, most_open: int = MOST_OPEN):
        self.length, self.most, self.next = length, most_open, first_id
        self.count = np.zeros(length + 1, np.int64)
        self.stacks: dict[int, list[list[Piece]]] = defaultdict(list)
        self.open = 0
        self.rows: list[tuple] = []

    def add(self, doc, ids: np.ndarray) -> None:
        n = len(ids)
        whole = n - n % self.length
        for a in range(0, whole, self.length):
            self._finish([Piece(doc, a, ids[a : a + self.length], n)])
        if whole < n:
            # A copy: a part of the array would keep the whole text's ids while its sequence is open.
            self._place(Piece(doc, whole, ids[whole:].copy(), n))

    def _place(self, piece: Piece) -> None:
        size, count = len(piece.ids), self.count
        levels = np.flatnonzero(count[: self.length - size + 1])
        after = levels + size
        change = 1 - 2 * count[levels] + np.where(after < self.length, 2 * count[after] + 1, 0)
        if len(levels) and (best := change.min()) <= 2 * count[size] + 1:
            level = int(levels[np.flatnonzero(change == best)[-1]])
            window = self._take(level)
        else:
            level, window = 0, []
        window.append(piece)
        self._put(level + size, window)
        if self.open > self.most:
            self.flush(final=False)

    def _take(self, level: int) -> list[Piece]:
        self.count[level] -= 1
        self.open -= 1
        return self.stacks[level].pop()

    def _put(self, level: int, window: list[Piece]) -> None:
        if level == self.length:
            self._finish(window)
        else:
            self.count[level] += 1
            self.open += 1
            self.stacks[level].append(window)

    def flush(self, final: bool = True) -> None:
        """Fill the fullest open sequences from the emptiest until one at most stays open."""
        windows = [(level, w) for level in sorted(self.stacks, reverse=True) for w in self.stacks[level]]
        self.stacks.clear()
        self.count[:] = 0
        self.open = 0
        lo, hi = 0, len(windows) - 1
        while lo < hi:
            level, window = windows[lo]
            gap = self.length - level
            while gap and lo < hi:
                less, source = windows[hi]
                piece = source.pop()
                size = len(piece.ids)
                if size > gap:
                    piece, rest = piece.cut(gap)
                    source.append(rest)
                    size = gap
                window.append(piece)
                gap, less = gap - size, less - size
                windows[hi] = (less, source)
                if not source:
                    hi -= 1
            windows[lo] = (self.length - gap, window)
            if not gap:
                self._finish(window)
                lo += 1
        if lo == hi:
            level, window = windows[lo]
            if final:
                self._powers(level, window)
            else:
                self._put(level, window)

    def _powers(self, level: int, window: list[Piece]) -> None:
        """The last, unfilled sequence becomes sequences of the powers of two that sum to its length."""
        part = 1 << level.bit_length()
        while window:
            part >>= 1
            if not level & part:
                continue
            need, taken = part, []
            while need:
                piece = window.pop(0)
                if len(piece.ids) > need:
                    piece, rest = piece.cut(need)
                    window.insert(0, rest)
                taken.append(piece)
                need -= len(piece.ids)
            self._finish(taken)

    def _finish(self, window: list[Piece]) -> None:
        at = 0
        for p in window:
            self.rows.append((p.doc, p.start, len(p.ids), zlib.crc32(p.ids.tobytes()), p.of, self.next, at))
            at += len(p.ids)
        self.next += 1

    def drain(self) -> list[tuple]:
        out, self.rows = self.rows, []
        return out


def pack(docs: DataFrame, tokenizer: str | None = None, length: int = LENGTH, end_id: int = END_ID) -> DataFrame:
    """One row per piece; see ``SHAPE``. ``tokenizer``: path of the vocabulary file, the same on all machines."""
    path = tokenizer or default_tokenizer()
    names = [x.split()[0] for x in SHAPE.split(", ")]

    def batch_of(rows):
        return pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=names)

    def run(batches):
        words = encoder(path)
        packer = Packer(TaskContext.get().partitionId() << 36, length)
        mark = np.array([end_id], "<u4")
        for batch in batches:
            ids, text = batch.column(0), batch.column(1)
            for a, b in slices(text, 1 << 19, 256):
                for doc, tokens in zip(ids.slice(a, b - a).to_pylist(), words.encode([t or "" for t in text.slice(a, b - a).to_pylist()]), strict=True):
                    packer.add(doc, np.concatenate([tokens, mark]))
                if len(packer.rows) >= 4096:
                    yield batch_of(packer.drain())
            del batch, ids, text  # before the next batch is read
        packer.flush()
        if packer.rows:
            yield batch_of(packer.drain())

    return pick(docs, "doc_id", "text").mapInArrow(run, SHAPE)


def op7_packing(spark, sf_dir: str) -> DataFrame:
    """Query: all documents packed into sequences of 4096 tokens."""
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
