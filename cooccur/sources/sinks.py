"""Where frames go."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_postings(post: DataFrame, path: str, buckets: int = 64) -> None:
    """Postings in folders by hash of the word, sorted by word and number: a prefix is the head of few row groups."""
    by = F.pmod(F.xxhash64("term"), F.lit(buckets)).cast("int")
    post.withColumn("bucket", by).repartition("bucket").sortWithinPartitions("bucket", "term", "rid").write.mode("overwrite").partitionBy("bucket").parquet(path)


def write_corpus_by_number(numbered: DataFrame, path: str, parts: int = 64) -> None:
    """Documents in ranges of their random number: the first n documents are the first files."""
    numbered.repartitionByRange(parts, "rid").sortWithinPartitions("rid").write.mode("overwrite").parquet(path)


def write_sketches(packed: DataFrame, table: str, buckets: int = 16) -> None:
    """A bucketed table of sketches: joins on the word need no shuffle."""
    packed.write.mode("overwrite").bucketBy(buckets, "term").sortBy("term").saveAsTable(table)


def write_report(df: DataFrame, path: str) -> None:
    df.coalesce(1).write.mode("overwrite").json(path)
