"""Counts of shared documents by matrix products are those of the join."""

from pyspark.sql import functions as F

from cooccur.operators import montecarlo, tables
from cooccur.plans import evaluation
from cooccur.plans.registry import Setup

SF = "/root/testdata/sf0.001"


def test_products_equal_the_join(spark, monkeypatch):
    s = Setup(spark, SF, top=40)
    words = sorted(r.term for r in s.vocab.collect())
    rows = s.inc.join(F.broadcast(s.vocab.select("term")), "term")
    rows = rows.unionByName(rows.where("doc_id % 5 = 0")).withColumn("rep", F.explode(F.array(F.lit(1), F.lit(2)))).where("rep = 1 or doc_id % 3 > 0").withColumn("rate", F.col("rep") / 10)
    wanted = sorted(map(tuple, tables.shared(rows, "doc_id", ("rep", "rate")).collect()))
    monkeypatch.setattr(tables, "PRODUCT", 7)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "50")
    try:
        found = sorted(map(tuple, tables.shared_products(rows, "doc_id", words, ("rep", "rate"), chunks=3).collect()))
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert found == wanted and len(found) > 1000
    samples = [montecarlo.replicate_tables(s.universe, s.inc, s.vocab, s.size, [7, 8], [0.1, 0.3], 5, w) for w in (None, words)]
    assert samples[0].exceptAll(samples[1]).isEmpty() and samples[1].exceptAll(samples[0]).isEmpty()


def test_the_large_experiment_joins_no_documents(spark, monkeypatch):
    monkeypatch.setattr(tables, "shared", None)
    monkeypatch.setattr(evaluation, "WORDS", 30)
    assert evaluation.large_experiment(spark, SF).count() == 36
