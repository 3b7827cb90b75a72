"""Repeated random numberings: how estimates scatter around the truth."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cooccur import shipped
from cooccur.operators.estimate import METHODS
from cooccur.operators.sketch import pack
from cooccur.operators.tables import sample_tables

#: Postings that are sent to every task of a block simulation at most.
MOST_POSTINGS = 5_000_000


def numbered(docs: DataFrame, seeds: list[int]) -> DataFrame:
    """rep, doc_id, rid: one numbering per seed, ranked within its replicate."""
    rows = docs.select("doc_id", F.explode(F.array(*map(F.lit, seeds))).alias("rep"))
    key = F.md5(F.concat(F.col("rep").cast("string"), F.lit(":"), F.col("doc_id").cast("string")).cast("binary"))
    return rows.withColumn("rid", F.row_number().over(Window.partitionBy("rep").orderBy(key, "doc_id")).cast("long"))


def grid(spark, freq: DataFrame, rates: list[float], floor: int | None) -> DataFrame:
    """term, rate, f, s. rates are few, so they are exploded beside each word."""
    sized = freq.withColumn("rate", F.explode(F.array(*(F.lit(float(r)) for r in rates))))
    wanted = F.ceil(F.col("rate") * F.col("f"))
    return sized.withColumn("s", F.least(F.col("f"), F.greatest(F.lit(floor or 1), wanted)).cast("long"))


def replicate_tables(docs: DataFrame, inc: DataFrame, freq: DataFrame, documents: int, seeds: list[int], rates: list[float], floor: int | None = None, words: list[str] | None = None) -> DataFrame:
    """Sample tables with rep and rate in front: postings are ranked once per replicate and cut at every rate."""
    post = inc.join(F.broadcast(freq.select("term")), "term").join(numbered(docs, seeds), "doc_id").select("rep", "term", "rid")
    ranked = post.withColumn("rn", F.row_number().over(Window.partitionBy("rep", "term").orderBy("rid")))
    rows = ranked.join(F.broadcast(grid(docs.sparkSession, freq, rates, floor)), "term").where("rn <= s")
    return sample_tables(pack(rows, ("rep", "rate", "term")), documents, keys=("rep", "rate"), words=words)


def estimates(tables: DataFrame, methods: list[str]) -> DataFrame:
    """rep, rate, x, y, n, method, a_hat, s11 and D."""
    wide = tables.withColumns({m: METHODS[m]() for m in methods})
    return wide.unpivot(["rep", "rate", "x", "y", "fx", "fy", "D", "n", "s11"], methods, "method", "a_hat")


def error_summary(found: DataFrame, truth: DataFrame) -> DataFrame:
    """rate, x, y, method with mse, var, bias and both relative to a; pairs without co-occurrence have no relative error."""
    joined = found.join(truth.select("x", "y", "a"), ["x", "y"])
    off = F.col("a_hat") - F.col("a")
    out = joined.groupBy("rate", "x", "y", "method", "a").agg(F.avg(off * off).alias("mse"), F.var_pop("a_hat").alias("var"), F.avg(off).alias("bias"), F.avg(F.col("D") / F.col("n")).alias("edn"), F.avg(F.col("s11")).alias("mean_s11"))
    good = F.col("a") > 0
    return out.withColumn("rmse_over_a", F.when(good, F.sqrt("mse") / F.col("a"))).withColumn("rel_bias", F.when(good, F.abs("bias") / F.col("a")))


def normalized_mae(found: DataFrame, truth: DataFrame) -> DataFrame:
    """rate, method, mae: mean absolute error over all pairs and replicates by the mean joint count."""
    mean = truth.agg(F.avg("a").alias("mean_a"))
    joined = found.join(truth.select("x", "y", "a"), ["x", "y"])
    errors = joined.groupBy("rate", "method").agg(F.avg(F.abs(F.col("a_hat") - F.col("a"))).alias("error"))
    return errors.join(F.broadcast(mean)).select("rate", "method", (F.col("error") / F.col("mean_a")).alias("mae"))


def improvement(errors: DataFrame, value: str, keys: list[str], better: str = "mle", base: str = "mf") -> DataFrame:
    """keys, gain: 1 - error(better) / error(base)."""
    left = errors.where(F.col("method") == better).select(*keys, F.col(value).alias("_b"))
    right = errors.where(F.col("method") == base).select(*keys, F.col(value).alias("_m"))
    return left.join(right, keys).select(*keys, F.when(F.col("_m") > 0, 1 - F.col("_b") / F.col("_m")).alias("gain"))


def _ratio_root(s11, s10, s01, s00, fx, fy, d) -> np.ndarray:
    """Vectorised root of the likelihood ratio."""
    rest = d - fx - fy
    lo, hi = np.maximum(s11, s00 - rest).astype(float), np.minimum(fx - s10, fy - s01).astype(float)
    first, last = lo.copy(), hi.copy()
    with np.errstate(divide="ignore", invalid="ignore"):
        for _ in range(50):
            a = (lo + hi) / 2
            up = (fx - a + 1 - s10) * (fy - a + 1 - s01) * (rest + a) * a > (fx - a + 1) * (fy - a + 1) * (rest + a - s00) * (a - s11)
            if s11.shape:
                up = np.where(s11 == 0, (fx - a + 1 - s10) * (fy - a + 1 - s01) * (rest + a) > (fx - a + 1) * (fy - a + 1) * (rest + a - s00), up)
            lo, hi = np.where(up, a, lo), np.where(up, hi, a)
    return np.clip((lo + hi) / 2, first, np.maximum(first, last))


def _smoothed_root(s11, s10, s01, s00, fx, fy, d) -> np.ndarray:
    """Vectorised maximum of the with-replacement likelihood with one added to each cell."""
    rest = d - fx - fy
    lo, hi = np.maximum(0, -rest) + np.zeros(len(s11)), np.minimum(fx, fy) + np.zeros(len(s11))
    with np.errstate(divide="ignore", invalid="ignore"):
        for _ in range(50):
            a = (lo + hi) / 2
            up = (s11 + 1) / a - (s10 + 1) / (fx - a) - (s01 + 1) / (fy - a) + (s00 + 1) / (rest + a) > 0
            lo, hi = np.where(up, a, lo), np.where(up, hi, a)
    return (lo + hi) / 2


def estimate_arrays(n, nx, ny, s11, fx, fy, d) -> dict[str, np.ndarray]:
    """The estimates that experiments compare, from arrays of sample tables."""
    s10, s01 = nx - s11, ny - s11
    s00 = n - nx - ny + s11

    def quadratic(plus: float) -> np.ndarray:
        two, b, c = 2.0 * (s11 + plus), s10 + plus, s01 + plus
        linear = fx * (two + c) + fy * (two + b)
        return 2 * two * fx * fy / (linear + np.sqrt(np.maximum(0, linear**2 - 4 * (two + b + c) * two * fx * fy)))

    return {
        "ind": np.zeros(len(n)) + fx * fy / d, "mf": d / n * s11, "mle": _ratio_root(s11, s10, s01, s00, fx, fy, d), "mle_s": _smoothed_root(s11, s10, s01, s00, fx, fy, d),
        "mle_approx": quadratic(0), "mle_approx_s": quadratic(1),
    }


def simulate(documents: int, lists: dict[str, np.ndarray], rates: list[float], replicates: int, seed: int, floor: int = 1) -> pd.DataFrame:
    """Moments of one block of replicates: rate, x, y, method, k, s1 (sum of a_hat), s2 (of squared errors), edn, yield."""
    rng, words = np.random.default_rng(seed), sorted(lists)
    pairs = [(x, y) for i, x in enumerate(words) for y in words[i + 1 :]]
    truth = {p: len(np.intersect1d(lists[p[0]], lists[p[1]])) for p in pairs}
    member = {w: np.isin(np.arange(documents), lists[w]) for w in words}
    sizes = {(w, r): min(len(lists[w]), max(floor, int(np.ceil(r * len(lists[w]))))) for w in words for r in rates}
    cells = {(r, p): [] for r in rates for p in pairs}
    for _ in range(replicates):
        order = rng.permutation(documents)  # documents by number
        seen = {w: np.cumsum(member[w][order]) for w in words}
        both = {p: np.cumsum(member[p[0]][order] & member[p[1]][order]) for p in pairs}
        for r in rates:
            reach = {w: int(np.searchsorted(seen[w], sizes[w, r])) for w in words}
            for x, y in pairs:
                last = min(reach[x], reach[y])
                cells[r, (x, y)].append((last + 1, seen[x][last], seen[y][last], both[x, y][last]))
    rows = []
    for (r, (x, y)), found in cells.items():
        n, nx, ny, s11 = np.array(found, dtype=np.int64).T
        fx, fy, a = len(lists[x]), len(lists[y]), truth[x, y]
        by = estimate_arrays(n, nx, ny, s11, float(fx), float(fy), documents)
        for method, est in by.items():
            rows.append((r, x, y, method, a, len(n), est.sum(), (est**2).sum(), ((est - a) ** 2).sum(), (documents / n).sum(), (s11 / max(a, 1)).sum()))
    return pd.DataFrame(rows, columns=["rate", "x", "y", "method", "a", "k", "s1", "sq", "s2", "edn", "share"])


def block_simulate(inc: DataFrame, docs: DataFrame, words: list[str], rates: list[float], replicates: int, blocks: int = 8, seed: int = 7, floor: int = 1) -> DataFrame:
    """Errors over very many replicates: rate, x, y, method, a, mse, bias, var, rmse_over_a, edn, share.

    A task simulates a block of replicates on the postings of a few words, whose number is checked, and hands on
    moments; the result has one row per rate, pair and method however many replicates there are.
    """
    place = docs.select("doc_id").withColumn("at", F.row_number().over(Window.orderBy("doc_id")) - 1)
    rows = inc.where(F.col("term").isin(words)).join(place, "doc_id").select("term", "at")
    if (found := rows.count()) > MOST_POSTINGS:
        raise ValueError(f"{found} postings are too many to send to every task; use replicate_tables")
    frame = rows.toPandas()
    lists, documents = {w: np.sort(g["at"].to_numpy()) for w, g in frame.groupby("term")}, docs.count()
    each = -(-replicates // blocks)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for block in frame["id"]:
                yield simulate(documents, lists, rates, each, seed * 1000 + int(block), floor)

    schema = "rate double, x string, y string, method string, a long, k long, s1 double, sq double, s2 double, edn double, share double"
    moments = shipped(inc.sparkSession.range(0, blocks, 1, blocks)).mapInPandas(run, schema)
    total = moments.groupBy("rate", "x", "y", "method", "a").agg(*(F.sum(c).alias(c) for c in ("k", "s1", "sq", "s2", "edn", "share")))
    mean = F.col("s1") / F.col("k")
    return total.select(
        "rate", "x", "y", "method", "a", F.col("k").alias("replicates"), (F.col("s2") / F.col("k")).alias("mse"), (mean - F.col("a")).alias("bias"),
        (F.col("sq") / F.col("k") - mean * mean).alias("var"), (F.sqrt(F.col("s2") / F.col("k")) / F.col("a")).alias("rmse_over_a"), (F.col("edn") / F.col("k")).alias("edn"), (F.col("share") / F.col("k")).alias("share"),
    )


def se_comparison(errors: DataFrame, freq: DataFrame, documents: int, method: str = "mle") -> DataFrame:
    """rate, x, y, se_theory, se_empirical, ratio (both by a), with the empirical mean of D/n in the formula."""
    from cooccur.operators.theory import var_mle

    x, y = freq.select(F.col("term").alias("x"), F.col("f").alias("fx")), freq.select(F.col("term").alias("y"), F.col("f").alias("fy"))
    rows = errors.where(F.col("method") == method).join(x, "x").join(y, "y")
    theory = F.sqrt(var_mle(F.col("a"), F.col("fx"), F.col("fy"), F.lit(documents), F.col("edn"))) / F.col("a")
    out = rows.select("rate", "x", "y", theory.alias("se_theory"), (F.sqrt(F.greatest("var", F.lit(0.0))) / F.col("a")).alias("se_empirical"))
    return out.withColumn("ratio", F.when(F.col("se_empirical") > 0, F.col("se_theory") / F.col("se_empirical")))


def large_errors(tables: DataFrame, truth: DataFrame) -> DataFrame:
    """rate, method, error (sum of absolute errors), pairs, truth (sum of joint counts) of sample tables with rep and rate in front.

    Joint counts ride along with the tables, every batch is estimated as arrays and hands on its sums only, so the number
    of pairs matters to the passes over them and to nothing else.
    """
    rows = tables.join(truth.select("x", "y", F.col("a").alias("true_a")), ["x", "y"]).select("rate", "n", "nx", "ny", "s11", "fx", "fy", "D", "true_a")

    def summed(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out = []
            for rate, own in frame.groupby("rate"):
                columns = [own[c].to_numpy().astype(float) for c in ("n", "nx", "ny", "s11", "fx", "fy", "D")]
                a = own["true_a"].to_numpy()
                out += [(rate, method, float(np.abs(est - a).sum()), len(own), int(a.sum())) for method, est in estimate_arrays(*columns).items()]
            yield pd.DataFrame(out, columns=["rate", "method", "error", "pairs", "truth"])

    partial = shipped(rows).mapInPandas(summed, "rate double, method string, error double, pairs long, truth long")
    return partial.groupBy("rate", "method").agg(*(F.sum(c).alias(c) for c in ("error", "pairs", "truth")))


def edn_ratio(tables: DataFrame, sized: DataFrame) -> DataFrame:
    """rate, x, y, edn, bound, ratio: the bound max(f/s) against the mean of D/n. sized: term, rate, f, s."""
    mean = tables.groupBy("rate", "x", "y").agg(F.avg(F.col("D") / F.col("n")).alias("edn"))
    side = lambda c: sized.select(F.col("term").alias(c), "rate", (F.col("f") / F.col("s")).alias(f"b{c}"))
    joined = mean.join(side("x"), ["x", "rate"]).join(side("y"), ["y", "rate"]).withColumn("bound", F.greatest("bx", "by"))
    return joined.select("rate", "x", "y", "edn", "bound", (F.col("bound") / F.col("edn")).alias("ratio"))


def nearest_words(freq: DataFrame, documents: int, shares: list[float]) -> list[tuple[str, int]]:
    """For each share, the word whose document frequency is nearest to it, ties by word."""
    out = []
    for share in shares:
        row = freq.orderBy(F.abs(F.col("f") / F.lit(float(documents)) - F.lit(share)), "term").first()
        out.append((row["term"], row["f"]))
    return out


__all__ = ["block_simulate", "edn_ratio", "error_summary", "estimates", "grid", "improvement", "nearest_words", "normalized_mae", "numbered", "replicate_tables", "se_comparison", "simulate"]
