"""Word forms and their ids as columns."""

from __future__ import annotations

import random

import numpy as np
from tokenizers import Tokenizer

from lexfree.llm import packing
from lexfree.llm.queries import default_tokenizer


def ids(parts):
    return [np.frombuffer(x, "<u4").tolist() for x in parts]


def test_odd_texts_as_the_tokenizer():
    t, coder, rng = Tokenizer.from_file(default_tokenizer()), packing.WordTokenizer(default_tokenizer()), random.Random(5)
    signs = "aAsStTrReEvVlLmMdDZ0 5'’\"-.,!<|>\t\n\r\xa1\xad\xb4\xd7\xf7\xdf\xe9\xc9\xff\xc0\xde"
    texts = ["".join(rng.choices(signs, k=rng.randint(0, 40))) for _ in range(4000)]
    texts += ["", "'", "''", "'s", "'l", "'ll", "'re", "'r", "'rex", "'lll", "a's's't", "x'", "x'v", "x'vE", "9's", ".'s", "\x85", "半", "ﬁ"]
    want = [t.encode(x, add_special_tokens=False).ids for x in texts]
    assert ids(coder.encode(texts)) == want
    assert ids(coder.encode(texts)) == want and ids(x for text in texts[-40:] for x in coder.encode([text])) == want[-40:]
    assert coder.encode([]) == [] and coder.encode(["", ""]) == [b"", b""]


def test_forms_outlast_a_task(monkeypatch):
    """Learned once by a worker, in few bytes a form."""
    coder, rng = packing.WordTokenizer(default_tokenizer()), random.Random(6)
    texts = [" ".join("".join(rng.choices("abcdeinrst", k=9)) for _ in range(600)) for _ in range(100)]
    first = coder.encode(texts)
    coder.rest()
    assert len(coder.known) > 55_000
    monkeypatch.setattr(coder, "_learn", None)
    assert coder.encode(texts) == first
    assert coder.known.nbytes + coder.ids.nbytes < 60 * len(coder.known)


def test_full_cache_keeps_the_last_forms(monkeypatch):
    t, coder = Tokenizer.from_file(default_tokenizer()), packing.WordTokenizer(default_tokenizer())
    monkeypatch.setattr(packing, "CACHED_WORDS", 4)
    for text, kept in (("one two three", 3), ("three four five", 3), ("five", 3), ("a b c d e f", 0), ("f one", 2)):
        assert ids(coder.encode([text])) == [t.encode(text, add_special_tokens=False).ids]
        assert len(coder.known) == len(coder.ids) == kept
