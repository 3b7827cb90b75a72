"""Operator 3 learns from every training word, however large the table, and its steps follow the gradient."""

import numpy as np
import pytest

vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
lm = pytest.importorskip("cooccur.llm.lm")


def test_every_word_is_the_goal_of_one_window(spark, monkeypatch):
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    model = lm.tables(path, {}, 1)
    texts = [b"", b" ", *(b" ".join(b"w%d unbelievable, x%d" % (j, k) for j in range(k * 40)) for k in range(1, 20))]
    monkeypatch.setattr(lm, "PIECE", 5000)  # texts of several parts
    expected = []
    for text in texts:
        line, begins = [-1] * (lm.CONTEXT - 1) + [model.end], []
        for ids in [*lm.ids_of(lm.tokens(text), path), [model.end]]:
            begins.append(len(line))
            line += ids
        expected += [tuple(line[at - lm.CONTEXT : at + 1]) for at in begins]
    rows = spark.createDataFrame([(False, t) for t in texts] + [(True, b"left out")], "held_out boolean, text binary")
    for words in (0, 10**12):
        windows = lm.Windows(model)
        for r in lm.spans(rows, path, model.end, lm.stride_for(words)).collect():
            windows.add(np.frombuffer(r.line, dtype="<i4"))
        assert sorted(map(tuple, windows.take().tolist())) == sorted(expected)


def test_steps_follow_the_gradient():
    model = lm.tables(vocabulary.path("byte_bpe_50k.tiktoken"), {}, 1)
    random = np.random.default_rng(3)
    rows = random.integers(0, len(model.embed), (300, lm.CONTEXT))
    masks = random.random(rows.shape) < 0.8
    masks[:, -1] = True
    goals = random.integers(0, lm.CLASSES, len(rows))
    learner, before = lm.Learner(model), [w.copy() for w in model.weights()]
    learner.learn(rows, masks, goals, 0.0)
    loss = lambda: -np.log(model.forward(rows, masks)[-1][np.arange(len(rows)), goals].astype(float)).mean()
    for w, (m, _) in zip(model.weights(), learner.moments, strict=True):
        way = random.normal(size=w.shape).astype(np.float32)
        start = w.copy()
        values = []
        for step in (0.005, -0.005):
            w[...] = start + step * way
            values.append(loss())
        w[...] = start
        assert (values[0] - values[1]) / 0.01 == pytest.approx(float((10 * m * way).sum()), rel=0.02, abs=2e-4)
    assert all(map(np.array_equal, before, model.weights()))
