"""Association measures of a 2x2 table with joint count a, margins fx, fy and D."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cosine(a: Column, fx: Column, fy: Column) -> Column:
    return a / F.sqrt(fx.cast("double") * fy)


def resemblance(a: Column, fx: Column, fy: Column) -> Column:
    return a / (fx + fy - a)


def _cells(a: Column, fx: Column, fy: Column, d: Column) -> list[tuple[Column, Column]]:
    """Each cell with its expectation under independence."""
    n = d.cast("double")
    return [(a, fx * fy / n), (fx - a, fx * (n - fy) / n), (fy - a, (n - fx) * fy / n), (n - fx - fy + a, (n - fx) * (n - fy) / n)]


def llr(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    """Twice the sum of observed times ln(observed / expected); an empty cell adds nothing."""
    parts = [F.when(o > 0, o * F.ln(o / e)).otherwise(0.0) for o, e in _cells(a, fx, fy, d)]
    return 2 * (parts[0] + parts[1] + parts[2] + parts[3])


def pmi(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    """ln of the ratio to independence; null without co-occurrence."""
    return F.when(a > 0, F.ln(a * d.cast("double") / (fx.cast("double") * fy)))


def chi2(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    n = d.cast("double")
    spread = fx * fy * (n - fx) * (n - fy)
    cross = a * n - fx.cast("double") * fy
    return F.when(spread > 0, n * cross * cross / spread)


def odds_ratio(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    off = (fx - a).cast("double") * (fy - a)
    return F.when(off > 0, a * (d - fx - fy + a) / off)


def dice(a: Column, fx: Column, fy: Column) -> Column:
    return 2 * a / (fx + fy)


def lift(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    return a * d.cast("double") / (fx.cast("double") * fy)


def confidence(a: Column, fx: Column) -> Column:
    return a / fx


def measures(a: Column) -> dict[str, Column]:
    """All measures for a frame with fx, fy, D."""
    fx, fy, d = F.col("fx"), F.col("fy"), F.col("D")
    return {
        "cosine": cosine(a, fx, fy), "resemblance": resemblance(a, fx, fy), "llr": llr(a, fx, fy, d), "pmi": pmi(a, fx, fy, d), "chi2": chi2(a, fx, fy, d),
        "odds_ratio": odds_ratio(a, fx, fy, d), "dice": dice(a, fx, fy), "lift": lift(a, fx, fy, d), "confidence": confidence(a, fx),
    }


def associate(tables: DataFrame, method: str = "mle_approx", names: tuple[str, ...] = ("cosine", "resemblance", "llr")) -> DataFrame:
    """Measures of estimated tables: estimate, complete, score."""
    from cooccur.operators.estimate import METHODS

    scored = tables.withColumn("a_hat", METHODS[method]())
    found = measures(F.col("a_hat"))
    return scored.select("x", "y", "fx", "fy", "D", "a_hat", *(found[n].alias(n) for n in names))
