"""Short benchmark items and excerpts of longer ones."""

import random

import pyarrow as pa

from blockfill.llm import decontaminate
from blockfill.llm.common import flat

WORDS = "the of and salt river stone cloud wind paper green window letter number iron house garden music winter summer bread".split()


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "ing", "er", "s"]) for _ in range(n))


def search(items, texts):
    index = decontaminate.Index(items)
    return {(r, int(index.item[w])) for r, w, *_ in index.search(*flat(pa.array(texts)))}


def test_short_items_alone_and_beside_long_ones():
    rng = random.Random(5)
    long = prose(rng, 60)
    for n in range(10, 34):
        short = "".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(n))
        for p in {0, n // 2, n - 1}:
            changed = short[:p] + "#" + short[p + 1 :]
            texts = [prose(rng, 9) + short + prose(rng, 9), prose(rng, 40), prose(rng, 9) + (changed if n >= 16 else short) + prose(rng, 9), long]
            assert search([(1, short)], texts) == {(0, 1), (2, 1)}
            assert search([(1, short), (2, long)], texts) == {(0, 1), (2, 1), (3, 2)}


def test_excerpts_at_every_offset():
    rng = random.Random(6)
    least = 55  # the shortest exact excerpt that is found wherever it begins
    for size in (60, 91, 150, 301):
        item = prose(rng, 80)[:size]
        starts = range(size - least + 1)
        texts = [prose(rng, 9) + "|" + item[a : a + least] + "|" + prose(rng, 9) for a in starts]
        assert search([(1, item)], [*texts, prose(rng, 60)]) == {(a, 1) for a in starts}
