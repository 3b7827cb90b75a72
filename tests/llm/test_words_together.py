"""Words and windows of many texts at once are those of one text after another."""

import random

import numpy as np
import pyarrow as pa
import pytest

lm = pytest.importorskip("cooccur.llm.lm")
from cooccur import _tokenizer_assets  # noqa: E402


def test_words_of_many_texts_are_those_of_each():
    r = random.Random(3)
    texts = [b"", b" \x0b", b" A b\x0b\x1cc\xc3\x89\xff  D ", *(bytes(r.choices(b"aZ\xc4\xa0\x00\x1c\x1f\x85 \t\n\x0b\x0c\r", k=r.randrange(60))) for _ in range(500))]
    words, n = lm.words_of(texts)
    assert n.tolist() == [len(lm.tokens(t)) for t in texts]
    assert words.to_pylist() == [w for t in texts for w in lm.tokens(t)]
    assert len(lm.words_of([b" "])[0]) == 0 and len(lm.words_of([])[0]) == 0


def test_groups_hold_every_part_once(monkeypatch):
    monkeypatch.setattr(lm, "PIECE", 40)
    monkeypatch.setattr(lm, "GROUP", 100)
    texts = [b"word " * k for k in (0, 3, 50, 1)]
    found = [x for group in lm.grouped(enumerate(texts)) for x in group]
    for k, text in enumerate(texts):
        mine = [(part, last) for j, part, last in found if j == k]
        assert b"".join(part for part, _ in mine) == text and [last for _, last in mine] == [False] * (len(mine) - 1) + [True]


def test_windows_of_many_lines_are_those_of_each():
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    model = lm.tables(path, {}, 1)
    r = np.random.default_rng(5)
    likely = np.flatnonzero(model.begins)[:50]
    lines = [np.where(r.random(k) < 0.5, r.choice(likely, k), r.integers(0, 50_000, k)).astype("<i4") for k in r.integers(0, 40, 300)]
    lines[5][:3] = -1
    packed = pa.array([x.tobytes() for x in lines], pa.binary())
    one, many, expected = lm.Windows(model), lm.Windows(model), []
    for line in lines:
        one.add(line)
        if one.size >= 64:
            expected.append(one.take())
    found = [x for part in (packed[:7], packed[7:7], packed[7:180], packed[180:]) for x in many.batches(part, 64)]
    assert [len(x) for x in found] == [len(x) for x in expected] and all(map(np.array_equal, found, expected))
    assert np.array_equal(one.take(), many.take())
