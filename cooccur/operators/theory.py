"""Variances, bounds and sampling rates in closed form, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _reciprocal_sum(a: Column, fx: Column, fy: Column, d: Column) -> Column:
    """Sum of one over each cell; null if a cell is empty or negative."""
    cells = [c.cast("double") for c in (a, fx - a, fy - a, d - fx - fy + a)]
    good = (cells[0] > 0) & (cells[1] > 0) & (cells[2] > 0) & (cells[3] > 0)
    return F.when(good, 1 / cells[0] + 1 / cells[1] + 1 / cells[2] + 1 / cells[3])


def fsc(d: Column, n: Column, exact: bool = True) -> Column:
    """Finite-sample correction of n out of d without replacement."""
    return (d - n).cast("double") / ((d - 1) if exact else d)


def var_mf_wr(a: Column, d: Column, n: Column) -> Column:
    """Variance of the margin-free estimate, drawn with replacement."""
    x = a.cast("double")
    return d.cast("double") / n * (x * (d - x) / d)


def var_mf(a: Column, d: Column, n: Column) -> Column:
    return var_mf_wr(a, d, n) * fsc(d, n)


def expected_cells(a: Column, fx: Column, fy: Column, d: Column, n: Column) -> dict[str, Column]:
    share = n.cast("double") / d
    return {"e11": share * a, "e10": share * (fx - a), "e01": share * (fy - a), "e00": share * (d - fx - fy + a)}


def fisher_information(a: Column, fx: Column, fy: Column, d: Column, n: Column) -> Column:
    """Expected sample cell over squared cell, summed; null with an empty cell."""
    return n.cast("double") / d * _reciprocal_sum(a, fx, fy, d)


def var_mle(a: Column, fx: Column, fy: Column, d: Column, inflation: Column) -> Column:
    """Variance of the maximum likelihood estimate. inflation: D/n, or its expectation for the unconditional variance."""
    return (inflation - 1) / _reciprocal_sum(a, fx, fy, d)


def expected_kmax(s: Column, f: Column, d: Column, exact: bool = True) -> Column:
    """Expected last number of a sketch."""
    return s * (d + 1.0) / (f + 1) if exact else s.cast("double") / f * d


def edn_bound(fx: Column, sx: Column, fy: Column, sy: Column) -> Column:
    """Lower bound of the expected D/n."""
    return F.greatest(fx.cast("double") / sx, fy.cast("double") / sy)


def dn_bound(fx: Column, sx: Column, fy: Column, sy: Column) -> Column:
    """Upper bound of the expected n/D."""
    return F.least(sx.cast("double") / fx, sy.cast("double") / fy)


def cv(a: Column, variance: Column) -> Column:
    return F.when(a > 0, F.sqrt(variance) / a)


def critical_rate(a: Column, fx: Column, fy: Column, d: Column, target: float = 0.5) -> Column:
    """Sampling rate n/D at which the coefficient of variation reaches the target."""
    x = a.cast("double")
    return 1 / (1 + target * target * x * x * _reciprocal_sum(a, fx, fy, d))


def elbow(rate: Column) -> Column:
    """What the standard error is proportional to."""
    return F.sqrt(1 / rate - 1)


def elbow_curve(spark, rates: list[float]) -> DataFrame:
    return spark.createDataFrame([(float(r),) for r in rates], "rate double").withColumn("factor", elbow(F.col("rate")))


def advise_rate(pairs: DataFrame, target: float = 0.5, floor: int = 20) -> DataFrame:
    """Adds the rate for a target cv, the 2 % rule's cv, and the sizes that follow with a floor."""
    a, fx, fy, d = (F.col(c) for c in ("a", "fx", "fy", "D"))
    rate = critical_rate(a, fx, fy, d, target)
    size = lambda f: F.least(f, F.greatest(F.lit(floor), F.ceil(rate * f)))
    return pairs.withColumns({"rate": rate, "cv_at_2pct": cv(a, var_mle(a, fx, fy, d, F.lit(50.0))), "sx": size(fx), "sy": size(fy)})
