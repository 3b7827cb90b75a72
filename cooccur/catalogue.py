"""All queries of the package with their DuckDB counterparts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.operators import measures, ranking
from cooccur.plans import core, evaluation, registry, surface  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens, numbers, sketches, sample tables, estimates, cosine, top 20."""
    scored = measures.associate(registry.Setup(spark, sf_dir).samples, names=("cosine",))
    return ranking.top_pairs(scored.withColumn("cosine", F.round("cosine", 6)), 20)


def queries() -> dict[str, registry.Query]:
    return dict(registry.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(registry.ORACLES)
