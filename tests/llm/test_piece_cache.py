"""The cache of merged pieces is bounded so that a worker stays small, and emptying it changes no id."""

import random

import pytest

vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
bpe = pytest.importorskip("cooccur.llm.bpe")


def test_a_full_cache_changes_no_id(monkeypatch):
    assert bpe.CACHE <= 1 << 18
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    random.seed(8)
    texts = [" ".join("".join(random.choices("abcdeé", k=6)) for _ in range(200)) for _ in range(5)]
    ids = lambda: [[i for p in pieces for i in p[0]] for _, pieces in bpe.Codec(path).encode(texts)]
    whole = ids()
    monkeypatch.setattr(bpe, "CACHE", 3)
    assert ids() == whole
