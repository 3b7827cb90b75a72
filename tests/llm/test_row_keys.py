"""The pipeline's stages on null and repeated ids: each row counts by itself."""

import random
from collections import Counter

import pytest

pipeline = pytest.importorskip("corpus_pipeline")
from cooccur.llm import langid, simhash  # noqa: E402


def sentence(seed, n=80):
    r = random.Random(seed)
    return " ".join(r.choice(["the", "house", "of", "and", "river", "people", "small", "were", "there", "morning", "light", "water"]) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    texts = {k: sentence(k) for k in range(8)}
    rows = [(k, texts[k], "a") for k in range(4)] + [(None, texts[4], "a"), (None, texts[5], "a"), (None, "12345 678", "a"), (0, texts[0], "a"), (3, texts[6], "a"), (None, texts[5], "a")]
    return spark.createDataFrame([(i, t, "en", s, len(t)) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long")


def test_rejected_rows_do_not_take_others_along(docs):
    model = langid.train(docs)
    kept = [r.text for r in langid.keep_identified(docs, model).collect()]
    assert Counter(kept) == Counter(r.text for r in docs.collect() if r.text != "12345 678")


def test_run_keeps_each_text_once(spark, docs, tmp_path):
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    stages = {}
    rows = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in pipeline.STAGES[:4]:
        rows = spark.createDataFrame(stage(spark, rows, str(tmp_path)).collect(), docs.schema)
        stages[name] = rows
    wanted = {(r.doc_id, r.text) for r in docs.collect() if r.text != "12345 678"}
    for name in ("exact dedup", "near-dedup"):
        found = [(r.doc_id, r.text) for r in stages[name].collect()]
        assert len(found) == len(wanted) and set(found) == wanted, name
    assert pipeline.run(spark, str(tmp_path)).count() == stages["mixing"].count()


def test_mixing_repeats_whole_rows(docs):
    """Words out are one and a half times those in, a row's whole text or a part of it, never more than its size."""
    out = pipeline.mix_sources(None, docs, "").collect()
    words = sum(len(r.text.split()) for r in docs.collect())
    assert sum(len(r.text.split()) for r in out) == int(1.5 * words + 0.5)
    sizes = Counter()
    for r in docs.collect():
        sizes[r.text] += 1
    assert all(any(set(r.text.split()) <= set(t.split()) and len(r.text.split()) <= len(t.split()) for t in sizes) for r in out)
    assert all(n <= 2 * sizes[t] for t, n in Counter(r.text for r in out).items() if t in sizes)


def test_fingerprints_of_rows_without_an_id_link_others(spark):
    words = [f"w{k}" for k in range(400)]
    # both are within 4 bits of the first, but not of one another
    rows = [(None, " ".join(words)), (7, " ".join([*words, "x0"])), (8, " ".join([*(f"x{k}" for k in range(23)), *words]))]
    found = {r.doc_id: r.component_id for r in simhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert found == {None: 7, 7: 7, 8: 7}
