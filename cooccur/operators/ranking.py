"""Ranked lists of pairs, and how well an estimated ranking agrees with the exact one."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top_pairs(scored: DataFrame, k: int, score: str = "cosine") -> DataFrame:
    """rank, x, y, score of the k best: a limit under the sort, so each task sends k rows at most."""
    best = scored.orderBy(F.col(score).desc(), "x", "y").limit(k)
    order = Window.orderBy(F.col(score).desc(), "x", "y")
    return best.select(F.row_number().over(order).cast("long").alias("rank"), "x", "y", F.col(score).alias("score"))


def top_neighbours(scored: DataFrame, k: int, score: str = "cosine") -> DataFrame:
    """term, rank, other, score: the k best partners of each word."""
    both = scored.select(F.col("x").alias("term"), F.col("y").alias("other"), F.col(score).alias("score")).unionByName(scored.select(F.col("y").alias("term"), F.col("x").alias("other"), F.col(score).alias("score")))
    order = Window.partitionBy("term").orderBy(F.col("score").desc(), "other")
    return both.withColumn("rank", F.row_number().over(order).cast("long")).where(F.col("rank") <= k).select("term", "rank", "other", "score")


def topk_agreement(gold: DataFrame, found: DataFrame, least: int = 3, most: int = 200) -> DataFrame:
    """k, agreement for k in least..most: the share of the gold top k that the other list's top k has."""
    joined = gold.select("x", "y", F.col("rank").alias("g")).join(found.select("x", "y", F.col("rank").alias("e")), ["x", "y"])
    meets = joined.select(F.greatest("g", "e").alias("at")).where(F.col("at") <= most)
    ks = gold.sparkSession.range(least, most + 1).select(F.col("id").alias("k"))
    by = meets.groupBy("at").agg(F.count("*").alias("m"))
    running = ks.join(F.broadcast(by), by["at"] <= ks["k"], "left").groupBy("k").agg(F.coalesce(F.sum("m"), F.lit(0)).alias("hits"))
    return running.select("k", (F.col("hits") / F.col("k")).alias("agreement"))


def precision_recall(gold: DataFrame, found: DataFrame, total: int, share: float = 0.01, shares: tuple[float, ...] = (0.002, 0.005, 0.01, 0.02, 0.05, 0.1)) -> DataFrame:
    """share, precision, recall: gold is the top `share`, the estimate's list varies. gold, found: rank, x, y to the largest share at least."""
    relevant = max(1, int(total * share))
    wanted = gold.where(F.col("rank") <= relevant).select("x", "y")
    ranks = found.join(wanted, ["x", "y"]).select(F.col("rank").alias("at"))
    cuts = gold.sparkSession.createDataFrame([(float(s), max(1, int(total * s))) for s in shares], "share double, k long")
    hits = cuts.join(ranks, ranks["at"] <= cuts["k"], "left").groupBy("share", "k").agg(F.count("at").alias("hits"))
    return hits.select("share", (F.col("hits") / F.col("k")).alias("precision"), (F.col("hits") / relevant).alias("recall"))
