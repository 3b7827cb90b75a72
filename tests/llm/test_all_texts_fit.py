"""The attention weights of operator 3 come from all training texts, not from a sample of them."""

import random

import numpy as np
import pytest

vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
lm = pytest.importorskip("cooccur.llm.lm")


def test_no_sample_of_the_training_texts_sets_the_scores(spark):
    random.seed(3)
    rows = [(k, " ".join(random.choices(["the", "house", "of", "river", f"w{k}"], k=40))) for k in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    one, all_ = ({r.doc_id: r.score for r in lm.score(docs, path, sample=n).collect()} for n in (1, 60))
    assert one == pytest.approx(all_, rel=1e-9)


def test_every_training_text_gives_spans(spark):
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    texts = [(k % 5 == 0, f"text{k} " + "word " * (k * 40)) for k in range(20)] + [(False, "")]
    rows = spark.createDataFrame([(held, t.encode()) for held, t in texts], "held_out boolean, text binary")
    for stride in (lm.stride_for(0), lm.stride_for(10**12)):
        lines = [np.frombuffer(r.line, dtype="<i4").tolist() for r in lm.spans(rows, path, 50_000, stride).collect()]
        begins = [lm.subwords(path).decode([i for i in line if 0 <= i < 50_000]).split() for line in lines if line[0] < 0]
        assert sorted(b[0] if b else "" for b in begins) == sorted(t.split()[0] if t else "" for held, t in texts if not held)
    # in a small table, every word is in a span
    lines = lm.spans(spark.createDataFrame([(False, b" ".join(b"w%d" % k for k in range(100)))], rows.schema), path, 50_000, lm.stride_for(100)).collect()
    seen = {w for r in lines for w in lm.subwords(path).decode([i for i in np.frombuffer(r.line, dtype="<i4").tolist() if 0 <= i < 50_000]).split()}
    assert seen == {f"w{k}" for k in range(100)}
