"""Where frames come from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.operators.tokens import incidence, incidence_from_columns, tag_stripped

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def from_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """CSV with a header and a given schema; nothing is inferred."""
    return spark.read.schema(schema).option("header", True).option("multiLine", True).option("escape", '"').csv(path)


def from_json_lines(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def stream(spark: SparkSession, path: str, schema: str, files_per_batch: int = 1) -> DataFrame:
    """New parquet files of a folder as micro-batches."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def corpus_docs(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """doc_id, text of a corpus of texts."""
    if key in ("docs", "docs_en"):
        docs = table(spark, sf_dir, "documents")
        return (docs.where("lang = 'en'") if key == "docs_en" else docs).select("doc_id", "text")
    if key == "pages":
        return table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), tag_stripped(F.col("html")).alias("text"))
    if key == "bench":
        return table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    if key == "conv":
        turns = table(spark, sf_dir, "conversations")
        return turns.select(F.col("conv_id").alias("doc_id"), "text")
    raise ValueError(f"no such corpus of texts: {key}")


def corpus(spark: SparkSession, sf_dir: str, key: str, min_len: int = 1) -> tuple[DataFrame, DataFrame]:
    """Universe (doc_id) and incidence (term, doc_id) of a corpus. Universes hold documents without words too."""
    if key in ("docs", "docs_en", "pages", "bench"):
        docs = corpus_docs(spark, sf_dir, key)
        return docs.select("doc_id"), incidence(docs, min_len=min_len)
    if key == "conv":
        turns = corpus_docs(spark, sf_dir, key)
        return turns.select("doc_id").distinct(), incidence(turns, min_len=min_len).distinct()
    if key in ("basket", "basket_brand"):
        lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
        orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("doc_id"))
        if key == "basket":
            return orders, incidence_from_columns(lines, "l_orderkey", "l_partkey")
        parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
        return orders, incidence_from_columns(lines.join(parts, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "p_brand")
    if key == "user_event":
        events = table(spark, sf_dir, "events").select("user_id", "event_type", F.concat(F.lit("k="), F.get_json_object("props", "$.k")).alias("k"))
        words = events.select("user_id", F.explode(F.array("event_type", "k")).alias("w"))
        return events.select(F.col("user_id").alias("doc_id")).distinct(), incidence_from_columns(words, "user_id", "w")
    if key == "doc_label":
        labels = table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
        docs = corpus_docs(spark, sf_dir, "docs").join(labels.select("doc_id"), "doc_id", "left_semi")
        marks = labels.select(F.explode(F.array(F.when(F.col("quality") == 1, "quality=1"), F.when(F.col("toxic") == 1, "toxic=1"))).alias("term"), "doc_id").where("term is not null")
        return labels.select("doc_id").distinct(), incidence(docs, min_len=min_len).unionByName(marks.distinct())
    if key == "vec_dim":
        vectors = table(spark, sf_dir, "embeddings")
        dims = vectors.select(F.col("vec_id").alias("doc_id"), F.posexplode("embedding").alias("i", "v")).where("v > 0")
        return vectors.select(F.col("vec_id").alias("doc_id")), dims.select(F.concat(F.lit("d"), F.lpad(F.col("i").cast("string"), 4, "0")).alias("term"), "doc_id")
    raise ValueError(f"no such corpus: {key}")
