"""Blocks of operator 3 are small enough for two workers beside an executor's heap."""

import pytest

pytest.importorskip("cooccur._tokenizer_assets")
lm = pytest.importorskip("cooccur.llm.lm")


def test_a_block_holds_eight_megabytes_on_average(spark):
    docs = spark.range(2000).selectExpr("id as doc_id", "'text' as text")
    assert lm._prepared(docs, 160 << 20).select("block").distinct().count() == 20
    assert lm.HELD <= 1 << 18
