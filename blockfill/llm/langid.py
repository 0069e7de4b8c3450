"""Language identification by a small convolutional network over bytes, written in numpy.

Bytes are reduced to about a hundred classes (letters without case, white space, digits, other ASCII, and the
bytes of multi-byte characters). Filters of widths 2, 3 and 4 run over embedded classes; each fixed-length window
keeps the largest answer of every filter, and a softmax layer reads these. A text is judged by the mean over all its
windows, weighted by their letters.

A filter's answer is a sum of one table entry per byte, so prediction adds two looked-up rows for each byte
(pairs of classes) instead of multiplying matrices, and whole Arrow buffers are handled at once.

Learning uses windows from a bounded sample of labelled rows: at most ``per_language`` rows of each of the
``MOST_LANGUAGES`` commonest languages, chosen by a hash of the id, ``windows_each`` windows a row. Rows whose crc32 of the id,
as text, leaves 2 when divided by 4 are held out and never learned from.

Nulls: a null text, or one without a letter, is ``und`` with score 0. Null languages are not learned from. With no
labelled rows at all every text is ``und``. Repeated rows are judged one by one; extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import flat, pick, slices

WINDOW, REACH = 128, 3
WIDTHS = (2, 3, 4)
MOST_LANGUAGES = 200


def _classes() -> np.ndarray:
    out = np.zeros(256, np.int64)  # 0 pads
    out[9:14] = out[32] = 1
    out[33:127] = 2
    out[48:58] = 3
    for k in range(26):
        out[65 + k] = out[97 + k] = 4 + k
    out[0x80:0xC0] = 30 + np.arange(64)
    out[0xC0:0xE0] = 94 + np.arange(32) // 4
    out[0xC3] = 102
    out[0xE0:0xF0] = 103
    out[0xF0:] = 104
    return out


CLASSES = _classes()
N_CLASSES = int(CLASSES.max()) + 1


@dataclass
class Model:
    languages: list[str]
    embed: np.ndarray  # classes x dim
    filters: list[np.ndarray]  # by width: width x dim x filters
    dense: np.ndarray  # features x languages
    bias: np.ndarray
    tables: tuple[np.ndarray, np.ndarray] | None = None

    def offsets(self) -> list[list[np.ndarray]]:
        return [[self.embed @ f[k] for k in range(len(f))] for f in self.filters]

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """Two tables by pair of classes: what bytes i, i+1 and what bytes i+2, i+3 add to each filter at i."""
        if self.tables is not None:
            return self.tables
        near, far = [], []
        for t in self.offsets():
            near.append((t[0][:, None, :] + t[1][None, :, :]).reshape(N_CLASSES**2, -1))
            zero = np.zeros_like(t[0])
            a, b = t[2] if len(t) > 2 else zero, t[3] if len(t) > 3 else zero
            far.append((a[:, None, :] + b[None, :, :]).reshape(N_CLASSES**2, -1))
        self.tables = (np.ascontiguousarray(np.concatenate(near, 1), np.float32), np.ascontiguousarray(np.concatenate(far, 1), np.float32))
        return self.tables


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def train(windows: np.ndarray, target: np.ndarray, languages: list[str], dim: int = 8, each: int = 12, epochs: int = 6, batch: int = 256, rate: float = 0.01, seed: int = 7) -> Model:
    """Adam on the cross-entropy. windows: n x (WINDOW + REACH) classes; target: n indexes of languages."""
    rng = np.random.default_rng(seed)
    m = Model(
        languages,
        rng.normal(0, 0.5, (N_CLASSES, dim)),
        [rng.normal(0, 0.5 / w**0.5, (w, dim, each)) for w in WIDTHS],
        rng.normal(0, 0.1, (each * len(WIDTHS), len(languages))),
        np.zeros(len(languages)),
    )
    params = [m.embed, *m.filters, m.dense, m.bias]
    first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    for _ in range(epochs):
        order = rng.permutation(len(windows))
        for at in range(0, len(order), batch):
            x, y = windows[order[at : at + batch]], target[order[at : at + batch]]
            n, rows = len(x), np.arange(len(x))[:, None]
            tables = m.offsets()
            kept, where = [], []
            for t in tables:
                conv = sum(t[k][x[:, k : k + WINDOW]] for k in range(len(t)))
                best = conv.argmax(1)
                where.append(best)
                kept.append(np.take_along_axis(conv, best[:, None, :], 1)[:, 0])
            pooled = np.concatenate(kept, 1)
            hidden = np.maximum(pooled, 0)
            error = _softmax(hidden @ m.dense + m.bias)
            error[np.arange(n), y] -= 1
            error /= n
            back = (error @ m.dense.T) * (pooled > 0)
            grads = [np.zeros_like(m.embed), *[np.zeros_like(f) for f in m.filters], hidden.T @ error, error.sum(0)]
            for i, best in enumerate(where):
                g = back[:, i * each : (i + 1) * each]
                for k in range(WIDTHS[i]):
                    byte = x[rows, best + k]
                    table_grad = np.zeros((N_CLASSES, each))
                    np.add.at(table_grad, (byte, np.broadcast_to(np.arange(each), byte.shape)), g)
                    grads[0] += table_grad @ m.filters[i][k].T
                    grads[1 + i][k] += m.embed.T @ table_grad
            step += 1
            for p, g, a, b in zip(params, grads, first, second, strict=True):
                a *= 0.9
                a += 0.1 * g
                b *= 0.999
                b += 0.001 * g * g
                p -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)
    return m


def as_windows(texts: list[str]) -> np.ndarray:
    out = np.zeros((len(texts), WINDOW + REACH), np.int64)
    for i, t in enumerate(texts):
        b = CLASSES[np.frombuffer(t.encode()[: WINDOW + REACH], np.uint8)]
        out[i, : len(b)] = b
    return out


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def learning_windows(docs: DataFrame, per_language: int = 600, windows_each: int = 8) -> tuple[list[str], list[int]]:
    """Texts of windows and their language. Only the drawn rows' windows come to the driver, a few MB."""
    known = pick(docs, "doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.length("text") > 0) & ~held_out(F.col("doc_id")))
    counts = known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(MOST_LANGUAGES).collect()
    if not counts:
        return [], []
    chance = F.lit(0.0)
    for r in counts:
        chance = F.when(F.col("lang") == r.lang, F.lit(per_language / r.n)).otherwise(chance)
    drawn = known.where((F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20))) < chance)
    cuts = F.expr(f"transform(sequence(1, {windows_each}), j -> substring(text, 1 + cast(pmod(xxhash64(doc_id, j), greatest(length(text) - {WINDOW}, 1)) as int), {WINDOW + REACH}))")
    rows = drawn.select("lang", F.explode(cuts).alias("w")).limit(2 * per_language * windows_each * len(counts)).collect()
    rows.sort(key=lambda r: (r.lang, r.w))
    return [r.w for r in rows], [r.lang for r in rows]


def fit(docs: DataFrame, **sample) -> Model | None:
    texts, langs = learning_windows(docs, **sample)
    if not texts:
        return None
    languages = sorted(set(langs))
    place = {x: i for i, x in enumerate(languages)}
    return train(as_windows(texts), np.array([place[x] for x in langs]), languages)


def predict_flat(model: Model, body: np.ndarray, ends: np.ndarray, at_once: int = 2048) -> tuple[np.ndarray, np.ndarray]:
    """Probabilities by row, and the number of letters' bytes of each row."""
    tables = model.pairs()
    sizes = np.diff(ends)
    each = (sizes + REACH + WINDOW - 1) // WINDOW
    first = np.concatenate([[0], np.cumsum(each)])
    codes = np.zeros(first[-1] * WINDOW + REACH + 1, np.int64)
    codes[np.arange(len(body)) + np.repeat(first[:-1] * WINDOW - ends[:-1], sizes)] = CLASSES[body]
    pair = codes[:-1] * N_CLASSES + codes[1:]
    letter = codes >= 4
    total = np.zeros((first[-1], len(model.languages)))
    for a in range(0, first[-1], at_once):
        b = min(a + at_once, first[-1])
        lo, hi = a * WINDOW, b * WINDOW
        conv = tables[0][pair[lo:hi]]
        conv += tables[1][pair[lo + 2 : hi + 2]]
        pooled = conv.reshape(b - a, WINDOW, -1).max(1)
        weight = letter[lo:hi].reshape(b - a, WINDOW).sum(1)
        total[a:b] = _softmax(np.maximum(pooled, 0) @ model.dense + model.bias) * weight[:, None]
    letters = np.concatenate([[0], np.cumsum(letter)])
    weight = letters[first[1:] * WINDOW] - letters[first[:-1] * WINDOW]
    sums = np.concatenate([np.zeros((1, total.shape[1])), np.cumsum(total, 0)])
    return (sums[first[1:]] - sums[first[:-1]]) / np.maximum(weight, 1)[:, None], weight


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row."""
    base = pick(docs, "doc_id", "text")
    shape = "doc_id long, lang_pred string, score double"

    def run(batches):
        for batch in batches:
            text = batch.column(1)
            for a, b in slices(text):
                part = text.slice(a, b - a)
                body, ends = flat(part)
                if model is None:
                    names, scores = ["und"] * (b - a), np.zeros(b - a)
                else:
                    odds, letters = predict_flat(model, body, ends)
                    best, scores = odds.argmax(1), np.clip(odds.max(1), 0, 1)
                    names = [model.languages[i] for i in best]
                    # Letters' bytes also hold signs of other scripts: texts without an ASCII letter are looked at.
                    plain = np.concatenate([[0], np.cumsum(((body | 32) >= 97) & ((body | 32) <= 122))])
                    for i in np.flatnonzero(plain[ends[1:]] == plain[ends[:-1]]):
                        if not any(map(str.isalpha, part[int(i)].as_py() or "")):
                            names[i], scores[i] = "und", 0.0
                yield pa.record_batch([batch.column(0).slice(a, b - a).cast(pa.int64()), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    out = base.mapInArrow(run, shape)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op10_language_id(spark, sf_dir: str) -> DataFrame:
    """Query: the language of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return identify(docs, fit(docs))
