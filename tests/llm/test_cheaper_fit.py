"""Operator 3: words that are encoded together and steps that go place by place are what they are one by one."""

import random
import time

import numpy as np
import pyarrow as pa
import pytest

vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
lm = pytest.importorskip("cooccur.llm.lm")


def test_words_encoded_together_are_those_of_each():
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    r = random.Random(6)
    some = "ab'sté7½\xa0\x85 　\x1c\x1f​'ll!?\U0001f600ก́"
    words = ["it's", "'s", "'", "'tis", "7a", "a7", "\xa0", "a\xa0", "\xa0a", "<|endoftext|>", *("".join(r.choices(some, k=r.randrange(1, 9))) for _ in range(3000))]
    words = [*(w.encode() for w in words), *(bytes(b for b in r.randbytes(r.randrange(1, 9)) if b not in b" \t\n\x0b\x0c\r") or b"\xff" for _ in range(3000))]
    words += [b"plain%d" % k for k in range(3000)]
    for words in (words, r.sample(words, len(words)), words[:1], []):
        flat, lengths = lm.packed_ids(pa.array(words, pa.binary()), path)
        expected = lm.ids_of(words, path)
        assert lengths.tolist() == list(map(len, expected))
        assert flat.tolist() == [i for ids in expected for i in ids]


def plain_sums(model, rows, masks, goals):
    """Gradients in double precision, window by window."""
    embed, query, key, value, bias, out, offset = (w.astype(float) for w in model.weights())
    grads = [np.zeros_like(w) for w in (embed, query, key, value, bias, out, offset)]
    for row, mask, goal in zip(rows, masks, goals, strict=True):
        x = embed[row]
        q, k, v = x[-1] @ query, x @ key, x @ value
        s = np.where(mask, k @ q / 4 + bias, -1e9)
        a = np.exp(s - s.max()) / np.exp(s - s.max()).sum()
        y = a @ v + x[-1]
        p = np.exp(y @ out + offset)
        d = (p / p.sum() - np.eye(lm.CLASSES)[goal]) / len(rows)
        dy = out @ d
        ds = a * (v @ dy - a @ (v @ dy))
        dq, dk, dv = ds @ k / 4, np.outer(ds, q) / 4, np.outer(a, dy)
        np.add.at(grads[0], row, dk @ key.T + dv @ value.T)
        grads[0][row[-1]] += dy + query @ dq
        for g, more in zip(grads[1:], (np.outer(x[-1], dq), x.T @ dk, x.T @ dv, ds, np.outer(y, d), d), strict=True):
            g += more
    return grads


def test_gradients_are_those_of_each_window():
    model = lm.tables(vocabulary.path("byte_bpe_50k.tiktoken"), {}, 1)
    r = np.random.default_rng(3)
    for w in model.weights():
        w += r.normal(0, 0.5, w.shape).astype(np.float32)
    for n in (1, 300):
        rows = r.integers(0, 40, (n, lm.CONTEXT))
        masks = r.random(rows.shape) < 0.7
        masks[:, -1] = True
        goals = r.integers(0, lm.CLASSES, n)
        learner = lm.Learner(model)
        learner.learn(rows, masks, goals, 0.0)
        for (m, _), g in zip(learner.moments, plain_sums(model, rows, masks, goals), strict=True):
            assert 10 * m == pytest.approx(g, rel=1e-3, abs=1e-4 * np.abs(g).max())


def test_a_step_takes_less_time_than_a_sort_of_its_windows():
    """Before, sums by embedding alone sorted the places of all windows and took more than half of a step."""
    model = lm.tables(vocabulary.path("byte_bpe_50k.tiktoken"), {}, 1)
    r = np.random.default_rng(3)
    rows, goals = r.integers(0, len(model.embed), (2048, lm.CONTEXT)), r.integers(0, lm.CLASSES, 2048)
    learner, masks, both = lm.Learner(model), np.ones(rows.shape, bool), r.normal(size=(rows.size, 32)).astype(np.float32)

    def sort():
        order = np.argsort(rows.ravel().astype(np.uint16), kind="stable")
        found = rows.ravel().take(order)
        starts = np.flatnonzero(np.concatenate(([True], found[1:] != found[:-1])))
        np.add.reduceat(both.take(order, axis=0) * both[:, :1], starts, axis=0)

    took = []
    for step in (lambda: learner.learn(rows, masks, goals, 0.0), sort):
        step()
        began = time.process_time()
        for _ in range(20):
            step()
        took.append(time.process_time() - began)
    assert took[0] < 2.5 * took[1]


def test_counts_of_subwords_are_those_of_a_loop(spark):
    r = random.Random(2)
    words = [(r.randrange(4), [r.choice([3, 70_000, *range(50)]) for _ in range(r.randrange(1, 6))]) for _ in range(500)]
    known = spark.createDataFrame([(c, bytearray(np.array(ids, "<i4").tobytes())) for c, ids in words], "c long, ids binary")
    expected = {}
    for c, ids in words:
        for i in ids if c else ():
            expected.setdefault(i, [0, 0, 0, 0])[0] += c
        for i, by in ((ids[0], (0, c, 1, 0)), (ids[-1], (0, 0, 0, c))) if c else ():
            expected[i] = [x + y for x, y in zip(expected[i], by, strict=True)]
    assert lm.subword_counts(known) == {i: tuple(x) for i, x in expected.items()}
    assert lm.subword_counts(known.where("c > 9")) == {}
