"""Document frequencies and postings lists."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def margins(inc: DataFrame) -> DataFrame:
    """term, f: in how many documents each word occurs."""
    return inc.groupBy("term").agg(F.count("*").alias("f"))


def corpus_size(docs: DataFrame) -> int:
    """D, documents without words included."""
    return docs.count()


def top_words(freq: DataFrame, k: int, min_len: int = 1) -> DataFrame:
    """The k most frequent words, ties by word."""
    return freq.where(F.length("term") >= min_len).orderBy(F.col("f").desc(), "term").limit(k)


def postings(inc: DataFrame, ids: DataFrame) -> DataFrame:
    """term, rid."""
    return inc.join(ids, "doc_id").select("term", "rid")


def packed(post: DataFrame) -> DataFrame:
    """term, rids ascending: for sketches and small corpora; a whole list of a frequent word is one row."""
    return post.groupBy("term").agg(F.sort_array(F.collect_list("rid")).alias("rids"))


def document_sample(inc: DataFrame, ids: DataFrame, n: int) -> DataFrame:
    """term, rid of the first n documents: a sample of exactly n, since numbers are random."""
    return postings(inc, ids.where(F.col("rid") <= n))


def postings_sample(post: DataFrame, size: Column | int, seed: int, freq: DataFrame | None = None) -> DataFrame:
    """term, rid: for each word, s postings chosen independently of the other words'."""
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.col("term"), F.lit(":"), F.col("rid").cast("string")).cast("binary"))
    rows = post.join(freq, "term") if freq is not None else post
    ranked = rows.withColumn("_rn", F.row_number().over(Window.partitionBy("term").orderBy(key, "rid")))
    return ranked.where(F.col("_rn") <= size).select("term", "rid")
