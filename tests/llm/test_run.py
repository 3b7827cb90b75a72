"""The whole pipeline on odd tables, and what it hands out."""

import hashlib
import os
import random

import pytest

pipeline = pytest.importorskip("corpus_pipeline")
from cooccur.llm import bpe  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string"


def sentence(seed, n=60):
    r = random.Random(seed)
    return " ".join(r.choice(["the", "house", "of", "and", "river", "people", "small", "were", "there", "morning"]) for _ in range(n))


def folders(spark):
    top = spark.sparkContext._jsc.sc().getCheckpointDir().get().removeprefix("file:")
    return {f"{d}/{x}" for d in os.listdir(top) if d.startswith("pipeline-") for x in os.listdir(f"{top}/{d}")}


def test_run_on_odd_rows(spark, tmp_path):
    texts = [sentence(k) for k in range(12)]
    rows = [(k, t, "en", "a", len(t), "clash") for k, t in enumerate(texts)]
    rows += [(None, sentence(90), None, None, 0, None), (None, None, None, None, None, None), (50, "", "en", "b", 0, "x"), rows[3], (40, texts[2] + " end", "en", "a", 1, "y"), (41, "z " * 20_000, "en", "b", 1, "y")]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    pipeline.ensure_checkpoint_dir(spark)
    before = folders(spark)
    out = pipeline.run(spark, str(tmp_path)).collect()
    assert {x.rsplit("/", 1)[1] for x in folders(spark) - before} == {"4"}
    found = {r.doc_id for r in out}
    assert found - {41} == {None, *range(12)}
    tokens = bpe.codec(pipeline._tokenizer_assets.path(pipeline.VOCABULARY))
    for r in out:
        assert r.n_tokens == len(r.ids) and hashlib.sha256(" ".join(map(str, r.ids)).encode()).hexdigest() == r.ids_sha256
        assert hashlib.sha256(tokens.decode(r.ids)).hexdigest() == r.decoded_sha256


def test_run_on_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0
