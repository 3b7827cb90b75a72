"""Conjunctive word queries: estimating pairs, choosing an order of joins, running it, and counts that stay monotone."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cooccur.operators.estimate import est_mle_approx
from cooccur.operators.tables import sample_tables


def estimate_query_pairs(packed: DataFrame, terms: list[str], documents: int) -> DataFrame:
    """x, y, fx, fy, a_hat of the pairs of a query; reads the sketches of its words only."""
    own = packed.where(F.col("term").isin(terms))
    return sample_tables(own, documents).select("x", "y", "fx", "fy", est_mle_approx().alias("a_hat"))


def _plan(spark, order: list[str], sizes: list[float | None]) -> DataFrame:
    rows = [(k, order[:k], order[k], sizes[k - 1]) for k in range(1, len(order))]
    return spark.createDataFrame(rows, "step long, left array<string>, right string, est_rows double")


def plan_rarest_first(freq: dict[str, int], joint: dict[tuple[str, str], float]) -> tuple[list[str], float]:
    """Words by frequency; rows after the first join."""
    order = sorted(freq, key=lambda t: (freq[t], t))
    return order, joint[tuple(sorted(order[:2]))]


def plan_by_association(freq: dict[str, int], joint: dict[tuple[str, str], float]) -> tuple[list[str], float]:
    """Start with the pair of least joint count; then add the word whose least joint count with those so far is least."""
    first = min(joint, key=lambda p: (joint[p], p))
    order = sorted(first, key=lambda t: (freq[t], t))
    while len(order) < len(freq):
        order.append(min((t for t in freq if t not in order), key=lambda t: (min(joint[tuple(sorted((t, o)))] for o in order), freq[t], t)))
    return order, joint[first]


def plan_frame(spark, pairs: DataFrame, kind: str = "association") -> DataFrame:
    """step, left, right, est_rows of a query's plan. pairs: estimate_query_pairs() or exact counts as a_hat.

    A query's words are few, so its pairs are planned on the driver.
    """
    rows = pairs.select("x", "y", "fx", "fy", "a_hat").collect()
    freq = {r.x: r.fx for r in rows} | {r.y: r.fy for r in rows}
    joint = {tuple(sorted((r.x, r.y))): float(r.a_hat) for r in rows}
    order, _ = (plan_by_association if kind == "association" else plan_rarest_first)(freq, joint)
    sizes = [min(joint[tuple(sorted(p))] for p in combinations(order[: k + 1], 2)) for k in range(1, len(order))]
    return _plan(spark, order, sizes)


def execute_plan(post: DataFrame, order: list[str]) -> DataFrame:
    """step, rows after each intersection, by semi-joins on the document number."""
    lists = {t: post.where(F.col("term") == t).select("rid") for t in order}
    current, steps = lists[order[0]], []
    for k, term in enumerate(order[1:], 1):
        current = current.join(lists[term], "rid", "left_semi")
        steps.append(current.agg(F.count("*").alias("rows")).select(F.lit(k).cast("long").alias("step"), F.lit(term).alias("right"), "rows"))
    out = steps[0]
    for step in steps[1:]:
        out = out.unionByName(step)
    return out


def first_join_rows(hits: DataFrame, pairs: DataFrame) -> DataFrame:
    """strategy, x, y, rows: the first join of the two strategies. hits: term, f; pairs: x, y, a."""
    rare = hits.orderBy("f", "term").limit(2).agg(F.array_sort(F.collect_list("term")).alias("t")).select(F.col("t")[0].alias("x"), F.col("t")[1].alias("y"))
    rarest = pairs.join(rare, ["x", "y"]).select(F.lit("rarest_first").alias("strategy"), "x", "y", F.col("a").alias("rows"))
    best = pairs.orderBy("a", "x", "y").limit(1).select(F.lit("association").alias("strategy"), "x", "y", F.col("a").alias("rows"))
    return rarest.unionByName(best)


def read_depth(k: int, fx: Column, fy: Column, a: Column) -> Column:
    """How far down the rarer list, in rank order, the k-th common page is expected."""
    return F.when(a > 0, F.least(F.least(fx, fy).cast("double"), F.ceil(k * F.least(fx, fy) / a).cast("double")))


def multiway_hits(packed: DataFrame, queries: list[list[str]], documents: int) -> DataFrame:
    """query_id, terms, n, shared, hits: margin-free counts of word sets from their sketches."""
    spark = packed.sparkSession
    asked = spark.createDataFrame([(k, sorted(q)) for k, q in enumerate(queries)], "query_id long, terms array<string>")
    rows = asked.withColumn("term", F.explode("terms")).join(packed, "term")
    met = rows.groupBy("query_id", "terms").agg(F.min("kmax").alias("n"), F.min("f").alias("fmin"), F.collect_list("ids").alias("lists"))
    common = F.aggregate(F.slice("lists", 2, F.size("lists")), F.element_at("lists", 1), lambda acc, ids: F.array_intersect(acc, ids))
    counted = met.withColumn("shared", F.size(common).cast("long")).withColumn("hits", F.least(F.col("fmin").cast("double"), F.lit(float(documents)) / F.col("n") * F.col("shared")))
    return counted.select("query_id", "terms", "n", "shared", "hits")


def monotone_hits(hits: DataFrame) -> DataFrame:
    """query_id, terms, hits: each set at most as frequent as any of its subsets."""
    sub = hits.select(F.col("terms").alias("_sub"), F.col("hits").alias("_hits"))
    contained = F.size(F.array_except(F.col("_sub"), F.col("terms"))) == 0
    return hits.join(sub, contained).groupBy("query_id", "terms").agg(F.min("_hits").alias("hits"))


def monotonicity_violations(hits: DataFrame) -> DataFrame:
    """How many (subset, superset) pairs count fewer for the subset."""
    sub = hits.select(F.col("terms").alias("_sub"), F.col("hits").alias("_hits"))
    contained = (F.size(F.array_except(F.col("_sub"), F.col("terms"))) == 0) & (F.size("_sub") < F.size("terms"))
    return hits.join(sub, contained & (F.col("_hits") < F.col("hits"))).agg(F.count("*").alias("violations"))
