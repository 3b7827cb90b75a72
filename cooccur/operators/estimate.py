"""Estimators of the joint count from sample tables, as column expressions.

A frame of sample tables has fx, fy, D, n, nx, ny, s11, s10, s01, s00. Every
estimator is an expression over these columns, so estimating is a projection:
no shuffle, no Python.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Halvings of the root search: enough for 1e-6 at D = 1e10.
HALVINGS = 60


def _c(name: str, plus: float = 0.0) -> Column:
    return F.col(name).cast("double") + plus


def feasible_range() -> tuple[Column, Column]:
    """Least and largest joint count that the margins and the sample allow."""
    rest = _c("D") - _c("fx") - _c("fy")
    return F.greatest(_c("s11"), _c("s00") - rest), F.least(_c("fx") - _c("s10"), _c("fy") - _c("s01"))


def est_independence() -> Column:
    """No sample at all: fx fy / D."""
    return _c("fx") * _c("fy") / _c("D")


def est_margin_free(smoothing: float = 0.0) -> Column:
    """The shared count scaled from n documents to D."""
    return _c("D") / (_c("n") + 4 * smoothing) * (_c("s11") + smoothing)


def mf_cells() -> dict[str, Column]:
    """All four cells scaled; the sums need not meet the margins."""
    return {cell: _c("D") / _c("n") * _c(own) for cell, own in (("a", "s11"), ("b", "s10"), ("c", "s01"), ("d", "s00"))}


def est_mle_approx(smoothing: float = 0.0) -> Column:
    """Two independent binomials, one per word: a root of a quadratic, in the form that doesn't cancel."""
    twice, s10, s01 = 2 * _c("s11", smoothing), _c("s10", smoothing), _c("s01", smoothing)
    fx, fy = _c("fx"), _c("fy")
    total, linear, constant = twice + s10 + s01, fx * (twice + s01) + fy * (twice + s10), twice * fx * fy
    root = 2 * constant / (linear + F.sqrt(F.greatest(F.lit(0.0), linear * linear - 4 * total * constant)))
    return F.when(total == 0, F.lit(None)).when(twice == 0, F.lit(0.0)).otherwise(root)


def _ratio_log(a: Column) -> Column:
    """Logarithm of the likelihood at a over that at a - 1, decreasing in a."""

    def part(cell: str, of: Column) -> Column:
        # where there is nothing to choose from, nothing was chosen
        return F.log1p(-F.coalesce(F.try_divide(_c(cell), of), F.lit(0.0)))

    rest = _c("D") - _c("fx") - _c("fy")
    return part("s10", _c("fx") - a + 1) + part("s01", _c("fy") - a + 1) - part("s00", rest + a) - part("s11", a)


def _bisected(lo: Column, hi: Column, value) -> Column:
    """Where a decreasing function changes sign; an end of the range if it doesn't."""

    def halve(at: Column, _: Column) -> Column:
        middle = (at["lo"] + at["hi"]) / 2
        up = value(middle) > 0
        return F.struct(F.when(up, middle).otherwise(at["lo"]).alias("lo"), F.when(up, at["hi"]).otherwise(middle).alias("hi"))

    start = F.struct(lo.alias("lo"), hi.alias("hi"))
    found = F.aggregate(F.sequence(F.lit(1), F.lit(HALVINGS)), start, halve, lambda at: (at["lo"] + at["hi"]) / 2)
    return F.when(lo >= hi, lo).otherwise(found)


def est_mle() -> Column:
    """Exact maximum likelihood: where the likelihood ratio of neighbours is one (the cubic's root in the feasible range).

    The search covers [lo, hi + 1): above lo the ratio is finite, and at hi + 1 it is zero.
    """
    lo, hi = feasible_range()
    nothing = (F.col("s11") + F.col("s10") + F.col("s01") + F.col("s00")) == 0
    return F.when(nothing, F.lit(None)).otherwise(F.greatest(lo, F.least(hi, _bisected(lo, hi, _ratio_log))))


def est_mle_int() -> Column:
    """The integer maximiser; of two equally likely ones the larger."""
    lo, hi = feasible_range()
    root = _bisected(lo, hi + 1 - 1e-9, _ratio_log)
    return F.when(lo >= hi, lo).otherwise(F.least(hi, F.greatest(lo, F.floor(root + 1e-7).cast("double"))))


def cubic_coefficients() -> dict[str, Column]:
    """c3..c0 of the cubic that the ratio of one leads to, grouped so that no two large terms cancel."""
    u, v, rest = _c("fx") + 1, _c("fy") + 1, _c("D") - _c("fx") - _c("fy")
    m = rest - _c("s00")
    s11, s10, s01, s00 = (_c(c) for c in ("s11", "s10", "s01", "s00"))
    cross = s10 * s01 - s10 * v - s01 * u
    return {
        "c3": _c("n"),
        "c2": cross + rest * (s10 + s01) - (u + v) * (s00 + s11) + s11 * m,
        "c1": rest * cross + u * v * (s00 + s11) - (u + v) * s11 * m,
        "c0": u * v * s11 * m,
    }


def est_mle_ratio() -> Column:
    """The integer maximiser by halving an integer range with the ratio test only."""
    lo, hi = feasible_range()

    def halve(at: Column, _: Column) -> Column:
        middle = F.floor((at["lo"] + at["hi"] + 1) / 2).cast("double")
        up = (at["lo"] < at["hi"]) & (_ratio_log(middle) >= -1e-12)
        return F.struct(F.when(up, middle).otherwise(at["lo"]).alias("lo"), F.when(up | (at["lo"] >= at["hi"]), at["hi"]).otherwise(middle - 1).alias("hi"))

    start = F.struct(lo.alias("lo"), F.greatest(lo, hi).alias("hi"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(40)), start, halve, lambda at: at["lo"])


def est_mle_wr(smoothing: float = 0.0) -> Column:
    """Maximum likelihood of four cells drawn with replacement, cut to [0, min(fx, fy)]."""
    fx, fy, rest = _c("fx"), _c("fy"), _c("D") - _c("fx") - _c("fy")

    def score(a: Column) -> Column:
        return F.try_divide(_c("s11", smoothing), a) - F.try_divide(_c("s10", smoothing), fx - a) - F.try_divide(_c("s01", smoothing), fy - a) + F.try_divide(_c("s00", smoothing), rest + a)

    lo, hi = F.greatest(F.lit(0.0), -rest), F.least(fx, fy)
    nothing = (F.col("n") + F.lit(smoothing)) == 0
    return F.when(nothing, F.lit(None)).otherwise(_bisected(lo, hi, score))


def est_from_resemblance(r: Column) -> Column:
    """The joint count that a resemblance stands for: biased, and it needs equal sizes."""
    return r * (_c("fx") + _c("fy")) / (1 + r)


def est_from_postings(found: Column, sx: Column, sy: Column) -> Column:
    """Intersection of independent random postings, scaled by both rates."""
    return found * _c("fx") * _c("fy") / (sx.cast("double") * sy.cast("double"))


METHODS = {
    "ind": est_independence,
    "mf": est_margin_free,
    "mf_r": est_margin_free,
    "mf_s": lambda: est_margin_free(1.0),
    "mle": est_mle,
    "mle_int": est_mle_int,
    "mle_ratio": est_mle_ratio,
    "mle_approx": est_mle_approx,
    "mle_approx_s": lambda: est_mle_approx(1.0),
    "mle_wr": est_mle_wr,
    "mle_s": lambda: est_mle_wr(1.0),
}


def clamped(estimate: Column) -> Column:
    lo, hi = feasible_range()
    return F.greatest(lo, F.least(hi, estimate))


def estimate(tables: DataFrame, methods: list[str], shape: str = "long", clamp: str = "none") -> DataFrame:
    """Adds a_hat of each method: as columns (wide), or as rows with method and status (long)."""
    columns = {m: clamped(METHODS[m]()) if clamp == "feasible" else METHODS[m]() for m in methods}
    wide = tables.withColumns(columns)
    if shape == "wide":
        return wide
    rest = [c for c in wide.columns if c not in columns]
    long = wide.unpivot(rest, list(columns), "method", "a_hat")
    return long.withColumn("status", F.when(F.col("a_hat").isNull(), "no_evidence").otherwise("ok"))


def argmax_candidates(tables: DataFrame) -> DataFrame:
    """x, y, a, loglik for every feasible integer: the brute-force maximiser for tests, in O(f) rows a pair.

    loglik is relative to the least feasible value, as running sum of the logarithms of the ratios.
    """
    from pyspark.sql import Window

    lo, hi = feasible_range()
    rows = tables.withColumn("a", F.explode(F.sequence(lo.cast("long"), hi.cast("long")))).withColumn("lo", lo)
    step = F.when(F.col("a") == F.col("lo"), F.lit(0.0)).otherwise(_ratio_log(F.col("a").cast("double")))
    return rows.withColumn("loglik", F.sum(step).over(Window.partitionBy("x", "y").orderBy("a")))


def mle_argmax(tables: DataFrame) -> DataFrame:
    """x, y, a_hat by brute force; ties go to the larger."""
    best = argmax_candidates(tables).groupBy("x", "y").agg(F.max(F.struct(F.round("loglik", 9).alias("l"), "a")).alias("m"))
    return best.select("x", "y", F.col("m.a").alias("a_hat"))


def mle_score(tables: DataFrame) -> DataFrame:
    """x, y, a_hat: root of the likelihood's derivative, whose sums over cells no built-in expresses (Arrow batches)."""

    def derivative(a: float, r) -> float:
        rest = r.D - r.fx - r.fy
        total = (1 / (a - np.arange(r.s11))).sum() - (1 / (r.fx - a - np.arange(r.s10))).sum()
        return total - (1 / (r.fy - a - np.arange(r.s01))).sum() + (1 / (rest + a - np.arange(r.s00))).sum()

    def root(r) -> float:
        rest = r.D - r.fx - r.fy
        lo, hi = max(r.s11 - 1.0 if r.s11 else 0.0, r.s00 - rest - 1.0), min(r.fx - r.s10, r.fy - r.s01) + 1.0
        lo, hi = max(lo, 0.0) + 1e-9, hi - 1e-9
        for _ in range(HALVINGS):
            middle = (lo + hi) / 2
            lo, hi = (middle, hi) if derivative(middle, r) > 0 else (lo, middle)
        return (lo + hi) / 2

    def batches(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame({"x": frame.x, "y": frame.y, "a_hat": [root(r) for r in frame.itertuples()]})

    from cooccur import shipped

    return shipped(tables.select("x", "y", "fx", "fy", "D", "s11", "s10", "s01", "s00")).mapInPandas(batches, "x string, y string, a_hat double")


def good_turing(tables: DataFrame) -> DataFrame:
    """Adds a_hat: margin-free with the shared count replaced by its frequency-of-frequency estimate.

    The histogram of shared counts is one small aggregate; counts whose successor never occurs stay as they are.
    """
    histogram = tables.groupBy("s11").agg(F.count("*").alias("m"))
    following = histogram.select((F.col("s11") - 1).alias("s11"), F.col("m").alias("m1"))
    both = F.broadcast(histogram.join(following, "s11", "left").withColumn("adjusted", F.when(F.col("m1").isNull(), F.col("s11").cast("double")).otherwise((F.col("s11") + 1) * F.col("m1") / F.col("m"))))
    return tables.join(both.select("s11", "adjusted"), "s11").withColumn("a_hat", F.least(_c("fx"), _c("fy"), _c("D") / _c("n") * F.col("adjusted"))).drop("adjusted")
