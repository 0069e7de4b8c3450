"""What a packing worker keeps is bounded, whatever the vocabulary and the texts' lengths."""

import random

import numpy as np

from blockfill.llm import packing


def test_bounded_words():
    e = packing.WordEncoder(packing.default_tokenizer())
    letters = "abcdefghijklmnopqrstuvwxyz"
    words = ["".join(letters[i // 26**k % 26] for k in range(4)) + "." for i in range(320_000)]
    for a in range(0, len(words), 10_000):
        e.encode([" ".join(words[a : a + 10_000])])
        assert sum(len(x) for x in vars(e).values() if isinstance(x, dict)) < 2 * 250_000 + 2 * 20_000 + 2
    assert words[-1] in e.words


def test_words_that_were_put_off_have_the_same_ids():
    e = packing.WordEncoder(packing.default_tokenizer(), most_words=50)
    rng = random.Random(4)
    for _ in range(60):
        texts = [" ".join("".join(rng.choice("abé'.,!1s") for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(0, 12))) for _ in range(10)]
        for t, ids in zip(texts, e.encode(texts), strict=True):
            assert list(ids) == e.tokenizer.encode(t, add_special_tokens=False).ids
    assert len(e.words) + len(e.old) < 1000


def test_open_sequences_keep_only_their_own_ids():
    p = packing.Packer()
    p.add(1, np.arange(4096 * 50 + 3, dtype="<u4"))
    (window,) = p.stacks[3]
    assert window[0].ids.base is None and window[0].ids.tolist() == [4096 * 50, 4096 * 50 + 1, 4096 * 50 + 2]
