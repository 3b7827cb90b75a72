"""Each generator of personal data adds spans that the base patterns miss."""

import random

import pytest

pii = pytest.importorskip("cooccur.llm.pii")


def test_every_generator_adds_spans(spark):
    random.seed(6)
    plain = ["the house of the river was small", "chapter 12 of 2019 and 3 more", "see wwwexamplecomlongaddress/about/team/people now"]
    texts = []
    for k in range(400):
        word, host = f"ann{k % 37}", f"host{k % 11}.org"
        texts += [f"{random.choice(plain)} {k}"]
        texts += [f"write to {word} [at] {host} please", f"call ({random.randint(200, 999)}) {random.randint(200, 999)}-{random.randint(1000, 9999)} today", f'a token = "{random.getrandbits(160):040x}" b']
    texts += ["ratio 7 (at) 3.5 of it"] * 20
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = {r.doc_id: r for r in pii.summary(docs).collect()}
    added = {kind: sum(any(s.startswith(kind + ":") for s in rows[i].spans.split(",")) for i, t in enumerate(texts) if sign in t) for kind, sign in (("email", "[at]"), ("number", "call ("), ("secret", "token ="))}
    assert all(n >= 390 for n in added.values()), added
    assert not any(rows[i].n_spans for i, t in enumerate(texts) if t.startswith(tuple(plain)))
    assert all(r.n_email == 0 for r in rows.values())


def test_labels_are_not_features():
    assert not {"changes", "written", "groups", "label", "check"} & set(pii.FEATURES)


def test_redacted_keeps_repeated_rows(spark):
    docs = spark.createDataFrame([(1, "mail a.b@example.com now"), (1, "mail a.b@example.com now"), (None, "x 10.0.0.1"), (2, None)], "doc_id long, text string")
    found = sorted((r.doc_id or 0, r.text) for r in pii.redacted(docs).collect())
    assert found == [(0, "x [ip]"), (1, "mail [email] now"), (1, "mail [email] now"), (2, "")]
