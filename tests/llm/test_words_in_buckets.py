"""Operator 3: words are exchanged in packed rows of a bucket, and come back with what the vocabulary says of each."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
lm = pytest.importorskip("cooccur.llm.lm")


def some_words(r, n):
    return [bytes(r.choices(b"ab\xc3\xa9\x00\xff", k=r.choice([1, 2, 3, 8, lm.LONG, lm.LONG + 1, 90]))) for _ in range(n)]


def test_a_word_has_one_bucket_and_packing_keeps_it():
    words = pa.array(some_words(random.Random(1), 2000), pa.binary())
    whole = lm.buckets_of(words, 7)
    assert whole.tolist() == [int(lm.buckets_of(words[k : k + 1], 7)[0]) for k in range(len(words))]
    assert min(np.bincount(lm.buckets_of(pa.array([b"w%d" % k for k in range(7000)], pa.binary()), 7), minlength=7)) > 800
    prefix = b"x" * 3 * lm.LONG
    assert min(np.bincount(lm.buckets_of(pa.array([prefix + b"%d" % k + prefix for k in range(7000)], pa.binary()), 7), minlength=7)) > 800
    for part in (words, words[5:900], words[:1]):
        some, order, ends, (packed, sizes) = lm.in_buckets(part, 7)
        back, n = lm.unpacked_words(packed, sizes)
        assert back.to_pylist() == part.take(pa.array(order)).to_pylist() and np.cumsum(n).tolist() == ends.tolist()
        assert np.repeat(some, n).tolist() == lm.buckets_of(back, 7).tolist()
        later, m = lm.unpacked_words(packed[1:], sizes[1:])
        assert later.to_pylist() == back.to_pylist()[n[0] :] and m.tolist() == n[1:].tolist()


def test_blocks_are_told_of_their_words(spark, monkeypatch):
    monkeypatch.setattr(lm, "HELD", 40)  # partial counts are handed on often
    path, r = vocabulary.path("byte_bpe_50k.tiktoken"), random.Random(4)
    kinds = [w for w in some_words(r, 300) if not w.isspace()]
    texts = [(k % 3 == 0, b" ".join(r.choices(kinds, k=r.randrange(60)))) for k in range(40)] + [(False, b""), (True, b" ")]
    expected = Counter({w: 0 for _, t in texts for w in lm.tokens(t)})
    for held, t in texts:
        expected.update([] if held else lm.tokens(t))
    rows = spark.createDataFrame([(h, bytearray(t)) for h, t in texts], "held_out boolean, text binary").repartition(3)
    for buckets in (1, 5):
        known = lm.vocabulary(rows, path, buckets).cache()
        assert known.count() <= buckets < len(expected)  # not a row for each word
        assert known.groupBy().sum("total", "kinds").first()[:] == (sum(expected.values()), sum(c > 0 for c in expected.values()))
        flat = spark.createDataFrame([(c, bytearray(np.array(i, "<i4").tobytes())) for (w, c), i in zip(expected.items(), lm.ids_of(list(expected), path), strict=True) if c], "c long, ids binary")
        assert lm.subword_counts(known) == lm.subword_counts(flat)
        wants = {block: r.choices(list(expected), k=k) for block, k in enumerate((50, 1, 300))}
        asked = []
        for block, words in wants.items():
            some, _, _, (packed, sizes) = lm.in_buckets(pa.array(words, pa.binary()), buckets)
            asked += [(int(b), block, bytearray(w), bytearray(s)) for b, w, s in zip(some, packed.to_pylist(), sizes.to_pylist(), strict=True)]
        answers = lm.answers_to(spark.createDataFrame(asked, "bucket int, block int, words binary, sizes binary").repartition(4), known).collect()
        assert len(answers) == len(asked)
        found = {block: [] for block in wants}
        for a in answers:
            words = lm.unpacked_words(pa.array([bytes(a.words)], pa.binary()), pa.array([bytes(a.sizes)], pa.binary()))[0].to_pylist()
            n = np.frombuffer(a.n, "<i4")
            ids = np.split(np.frombuffer(a.ids, "<i4"), np.cumsum(n)[:-1])
            found[a.block] += zip(words, np.frombuffer(a.c, "<i8").tolist(), map(tuple, ids), strict=True)
        for block, words in wants.items():
            own = zip(words, (expected[w] for w in words), map(tuple, lm.ids_of(words, path)), strict=True)
            assert sorted(found[block]) == sorted(own)
        known.unpersist()
