"""Collects queries with their DuckDB counterparts."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.operators import numbering, postings, sketch, tables
from cooccur.plans import sql as S
from cooccur.sources.tables import corpus, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None, extra: dict[str, str] | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = S.sql(oracle, extra)
        return f

    return add


def r6(c: Column) -> Column:
    return F.round(c.cast("double"), 6)


class Setup:
    """The default slice: English documents, their most frequent words, one numbering, one size policy."""

    def __init__(self, spark: SparkSession, sf_dir: str, key: str = "docs_en", top: int = S.TOP, seed: int = S.SEED, policy: sketch.SizePolicy | None = None, min_len: int = 2) -> None:
        self.spark, self.sf_dir, self.key, self.top, self.seed, self.min_len = spark, sf_dir, key, top, seed, min_len
        self.policy = policy or sketch.RateWithFloor(S.RATE, S.FLOOR)
        self.universe, self.inc = corpus(spark, sf_dir, key, min_len)

    def table(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)

    @cached_property
    def size(self) -> int:
        return postings.corpus_size(self.universe)

    @cached_property
    def margins(self) -> DataFrame:
        return postings.margins(self.inc)

    @cached_property
    def vocab(self) -> DataFrame:
        """top words: a bounded table, whatever the collection."""
        return postings.top_words(self.margins, self.top)

    @cached_property
    def ids(self) -> DataFrame:
        return numbering.assign_ids(self.universe, self.seed)

    @cached_property
    def post(self) -> DataFrame:
        words = self.inc.join(F.broadcast(self.vocab.select("term")), "term")
        return postings.postings(words, self.ids)

    @cached_property
    def packed(self) -> DataFrame:
        return sketch.sketch(self.post, self.vocab, self.policy)

    @cached_property
    def exact(self) -> DataFrame:
        """x, y, fx, fy, D, a, b, c, d_none."""
        return tables.exact_tables(self.inc, self.vocab, self.size)

    @cached_property
    def samples(self) -> DataFrame:
        return tables.sample_tables(self.packed, self.size)


def listed(df: DataFrame, col: str = "ids") -> DataFrame:
    """Arrays of numbers as text, which both engines print alike."""
    return df.withColumn(col, F.array_join(F.transform(col, lambda i: i.cast("string")), ","))
