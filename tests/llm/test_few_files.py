"""Connected components of few links, in a session that shuffles into many partitions."""

import pytest

simhash = pytest.importorskip("cooccur.llm.simhash")

MANY = {"spark.sql.shuffle.partitions": "100", "spark.sql.adaptive.coalescePartitions.enabled": "false"}


def test_components_of_few_links_write_few_shuffle_files(spark):
    before = {k: spark.conf.get(k) for k in MANY}
    for k, v in MANY.items():
        spark.conf.set(k, v)
    try:
        edges = simhash.cut(spark.range(300).selectExpr("id as a", "id + 1 as b").where("a % 10 <> 9"))
        disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
        known = set(disk.getAllFiles().mkString("\n").split("\n"))
        found = {r.node: r.component for r in simhash.components(edges).collect()}
        wrote = set(disk.getAllFiles().mkString("\n").split("\n")) - known
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert found == {k: k // 10 * 10 for k in range(300) if k % 10}
    assert len(wrote) < 1000
