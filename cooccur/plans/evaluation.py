"""Theory, Monte Carlo, ranked retrieval, planning and the experiments' workloads as queries."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from cooccur.operators import estimate, measures, montecarlo, ranking, resemblance, sketch, tables, theory
from cooccur.plans import planner
from cooccur.plans import sql as S
from cooccur.plans.registry import Setup, query, r6
from cooccur.sources import fixtures
from cooccur.sources.tables import corpus, table

_FOUR = "x, y, fx, fy, D, a"
_RS = "(1::DOUBLE / a + 1::DOUBLE / (fx - a) + 1::DOUBLE / (fy - a) + 1::DOUBLE / (D - fx - fy + a))"
_GOOD = "a > 0 AND fx > a AND fy > a AND D - fx - fy + a > 0"


def _with_truth(s: Setup):
    return s.samples.join(s.exact.select("x", "y", "a"), ["x", "y"])


_TRUTH = "(SELECT p.*, a FROM pairs_st p JOIN exact e ON p.x = e.x AND p.y = e.y)"


def _theory(name: str, expression: str, column, where: str = "TRUE"):
    @query(name, f"SELECT x, y, round({expression}, 6) AS value FROM {_TRUTH} WHERE {where}")
    def run(spark, d):
        return _with_truth(Setup(spark, d)).where(where.replace("TRUE", "true")).select("x", "y", r6(column()).alias("value"))

    return run


_WR = "D::DOUBLE / n * (a::DOUBLE * (D - a) / D)"
_theory("var_mf", f"{_WR} * (D - n) / (D - 1)", lambda: theory.var_mf(F.col("a"), F.col("D"), F.col("n")))
_theory("var_mf_wr", _WR, lambda: theory.var_mf_wr(F.col("a"), F.col("D"), F.col("n")))
_theory("fsc", "(D - n)::DOUBLE / (D - 1)", lambda: theory.fsc(F.col("D"), F.col("n")))
_theory("fsc_approx", "(D - n)::DOUBLE / D", lambda: theory.fsc(F.col("D"), F.col("n"), exact=False))
_theory("fisher", f"n::DOUBLE / D * {_RS}", lambda: theory.fisher_information(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), F.col("n")), _GOOD)
_theory("var_mle", f"(D::DOUBLE / n - 1) / {_RS}", lambda: theory.var_mle(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), F.col("D") / F.col("n")), _GOOD)
_theory("cv_pairs", f"sqrt((D::DOUBLE / n - 1) / {_RS}) / a", lambda: theory.cv(F.col("a"), theory.var_mle(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), F.col("D") / F.col("n"))), _GOOD)


@query("expected_cells", f"SELECT x, y, round(n::DOUBLE / D * a, 6) AS e11, round(n::DOUBLE / D * (fx - a), 6) AS e10, round(n::DOUBLE / D * (fy - a), 6) AS e01, round(n::DOUBLE / D * (D - fx - fy + a), 6) AS e00 FROM {_TRUTH}")
def expected_cells(spark, d):
    cells = theory.expected_cells(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), F.col("n"))
    return _with_truth(Setup(spark, d)).select("x", "y", *(r6(c).alias(k) for k, c in cells.items()))


def _sizes(s: Setup):
    sized = sketch.sizes(s.vocab, s.policy)
    side = lambda c: sized.select(F.col("term").alias(c), F.col("s").alias(f"s{c}"))
    return s.exact.join(side("x"), "x").join(side("y"), "y")


_BOUND = "greatest(fx::DOUBLE / sx, fy::DOUBLE / sy)"


@query("var_uncond", f"SELECT x, y, round(({_BOUND} - 1) / {_RS}, 6) AS value FROM exact e JOIN (SELECT x, y, sx, sy FROM pairs) USING (x, y) WHERE {_GOOD}")
def var_uncond(spark, d):
    rows = _sizes(Setup(spark, d)).where(_GOOD)
    bound = theory.edn_bound(F.col("fx"), F.col("sx"), F.col("fy"), F.col("sy"))
    return rows.select("x", "y", r6(theory.var_mle(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), bound)).alias("value"))


@query("expected_kmax", "SELECT term, round(s * (D + 1.0::DOUBLE) / (f + 1), 6) AS expected, round(s::DOUBLE / f * D, 6) AS approximate, kmax FROM sk CROSS JOIN big")
def expected_kmax(spark, d):
    s = Setup(spark, d)
    f, z, n = F.col("f"), F.col("s"), F.lit(s.size)
    return s.packed.select("term", r6(theory.expected_kmax(z, f, n)).alias("expected"), r6(theory.expected_kmax(z, f, n, exact=False)).alias("approximate"), "kmax")


@query("edn_bound", f"SELECT x, y, round({_BOUND}, 6) AS edn_least, round(least(sx::DOUBLE / fx, sy::DOUBLE / fy), 6) AS dn_most FROM pairs")
def edn_bound(spark, d):
    args = F.col("fx"), F.col("sx"), F.col("fy"), F.col("sy")
    return _sizes(Setup(spark, d)).select("x", "y", r6(theory.edn_bound(*args)).alias("edn_least"), r6(theory.dn_bound(*args)).alias("dn_most"))


@query("var_dominance", f"SELECT count(*)::BIGINT AS pairs, count(*) FILTER ((D::DOUBLE / n - 1) / {_RS} <= {_WR} * (D - n) / (D - 1) * (1 + 1e-9))::BIGINT AS smaller FROM {_TRUTH} WHERE {_GOOD}")
def var_dominance(spark, d):
    rows = _with_truth(Setup(spark, d)).where(_GOOD)
    smaller = theory.var_mle(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), F.col("D") / F.col("n")) <= theory.var_mf(F.col("a"), F.col("D"), F.col("n")) * (1 + 1e-9)
    return rows.agg(F.count("*").alias("pairs"), F.count(F.when(smaller, 1)).alias("smaller"))


@query("elbow_curve", "SELECT rate, round(sqrt(1 / rate - 1), 6) AS factor FROM (VALUES (0.001::DOUBLE), (0.005::DOUBLE), (0.01::DOUBLE), (0.02::DOUBLE), (0.05::DOUBLE), (0.1::DOUBLE), (0.5::DOUBLE)) t(rate)")
def elbow_curve(spark, d):
    return theory.elbow_curve(spark, [0.001, 0.005, 0.01, 0.02, 0.05, 0.1, 0.5]).select("rate", r6(F.col("factor")).alias("factor"))


_CURVE = {"curve": "SELECT 'D/' || k AS setting, d AS D, d::DOUBLE / k AS fx, d::DOUBLE / k / 10 AS fy, d::DOUBLE / k / 200 AS a FROM (VALUES (1000000::BIGINT), (10000000::BIGINT), (100000000::BIGINT), (1000000000::BIGINT), (10000000000::BIGINT)) t(d), (VALUES (100), (1000), (10000)) u(k)"}
_CRITICAL = f"1 / (1 + 0.25::DOUBLE * a * a * {_RS})"


@query("critical_rate_curve", f"SELECT setting, D, round({_CRITICAL}, 12) AS rate FROM curve", _CURVE)
def critical_rate_curve(spark, d):
    return fixtures.rate_curve(spark).select("setting", "D", F.round(theory.critical_rate(F.col("a"), F.col("fx"), F.col("fy"), F.col("D"), 0.5), 12).alias("rate"))


@query("advise_rate", f"SELECT x, y, round({_CRITICAL}, 9) AS rate, round(sqrt(49 / {_RS}) / a, 6) AS cv_at_2pct, least(fx, greatest(20, ceil({_CRITICAL} * fx)))::BIGINT AS sx, least(fy, greatest(20, ceil({_CRITICAL} * fy)))::BIGINT AS sy FROM four_published")
def advise_rate(spark, d):
    rows = theory.advise_rate(fixtures.four_words(spark))
    return rows.select("x", "y", F.round("rate", 9).alias("rate"), r6(F.col("cv_at_2pct")).alias("cv_at_2pct"), F.col("sx").cast("long").alias("sx"), F.col("sy").cast("long").alias("sy"))


# Monte Carlo on four words and on many pairs

class Four:
    """The four words whose document frequencies are nearest to the published shares, under three numberings."""

    def __init__(self, spark, d) -> None:
        self.s = Setup(spark, d)
        words = montecarlo.nearest_words(self.s.margins, self.s.size, fixtures.FOUR_SHARES)
        self.freq = spark.createDataFrame(words, "term string, f long")
        self.inc = self.s.inc.join(F.broadcast(self.freq.select("term")), "term").persist()  # four words' postings
        self.truth = tables.exact_tables(self.inc, self.freq, self.s.size)
        self.tables = montecarlo.replicate_tables(self.s.universe, self.inc, self.freq, self.s.size, S.SEEDS, S.RATES)
        self.methods = ["ind", "mf", "mle", "mle_approx", "mle_approx_s", "mle_s"]

    def errors(self):
        return montecarlo.error_summary(montecarlo.estimates(self.tables, self.methods), self.truth)


_REP = S.bisected("rep_pairs_st", S.RATIO_UP, *S.FEASIBLE, keys="rep, rate, x, y")
_FOUND = {
    **_REP, **{k.replace("root", "smooth"): v.replace("rec_root", "rec_smooth") for k, v in S.bisected("rep_pairs_st", S.smoothed_up(1), "greatest(0, fx + fy - D)", "least(fx, fy)", keys="rep, rate, x, y").items()},
    "found_all": f"SELECT rep, rate, x, y, D, n, s11, 'mle_s' AS method, a_hat AS v FROM smooths UNION ALL SELECT rep, rate, x, y, D, n, s11, 'ind', {S.IND} FROM rep_pairs_st UNION ALL SELECT rep, rate, x, y, D, n, s11, 'mf', {S.MF} FROM rep_pairs_st UNION ALL SELECT rep, rate, x, y, D, n, s11, 'mle', a_hat FROM roots UNION ALL SELECT rep, rate, x, y, D, n, s11, 'mle_approx', {S.approx()} FROM rep_pairs_st UNION ALL SELECT rep, rate, x, y, D, n, s11, 'mle_approx_s', {S.approx(1)} FROM rep_pairs_st",
    "errs": "SELECT rate, x, y, method, a, avg((v - a) * (v - a)) AS mse, avg(v * v) - avg(v) * avg(v) AS var, avg(v - a) AS bias, avg(D::DOUBLE / n) AS edn FROM found_all JOIN four_exact USING (x, y) GROUP BY ALL",
}


@query("mc_mse", "SELECT rate, x, y, method, round(mse, 4) AS mse, round(sqrt(mse) / a, 5) AS rmse_over_a FROM errs WHERE a > 0", _FOUND)
def mc_mse(spark, d):
    return Four(spark, d).errors().where("a > 0").select("rate", "x", "y", "method", F.round("mse", 4).alias("mse"), F.round("rmse_over_a", 5).alias("rmse_over_a"))


@query("mc_bias", "SELECT rate, x, y, method, round(bias, 4) AS bias, round(abs(bias) / a, 5) AS rel_bias FROM errs WHERE a > 0", _FOUND)
def mc_bias(spark, d):
    return Four(spark, d).errors().where("a > 0").select("rate", "x", "y", "method", F.round("bias", 4).alias("bias"), F.round("rel_bias", 5).alias("rel_bias"))


@query("mc_identity", "SELECT count(*)::BIGINT AS rows, count(*) FILTER (abs(mse - var - bias * bias) <= 1e-6 * (1 + mse))::BIGINT AS holds FROM errs", _FOUND)
def mc_identity(spark, d):
    """Mean squared error is variance plus squared bias, in every row."""
    holds = F.abs(F.col("mse") - F.col("var") - F.col("bias") * F.col("bias")) <= 1e-6 * (1 + F.col("mse"))
    return Four(spark, d).errors().agg(F.count("*").alias("rows"), F.count(F.when(holds, 1)).alias("holds"))


@query("mc_se", f"SELECT rate, x, y, round(sqrt((edn - 1) / {_RS}) / a, 5) AS se_theory, round(sqrt(greatest(var, 0)) / a, 4) AS se_empirical FROM errs JOIN four_exact USING (x, y, a) CROSS JOIN big WHERE method = 'mle' AND {_GOOD}", _FOUND)
def mc_se(spark, d):
    four = Four(spark, d)
    rows = montecarlo.se_comparison(four.errors(), four.freq, four.s.size).where("se_theory is not null")
    return rows.select("rate", "x", "y", F.round("se_theory", 5).alias("se_theory"), F.round("se_empirical", 4).alias("se_empirical"))


@query("edn_ratio", f"SELECT rate, x, y, round({_BOUND} / edn, 5) AS ratio FROM (SELECT rate, x, y, fx, fy, sx, sy, avg(D::DOUBLE / n) AS edn FROM rep_pairs CROSS JOIN big GROUP BY ALL)")
def edn_ratio(spark, d):
    four = Four(spark, d)
    sized = montecarlo.grid(spark, four.freq, S.RATES, None)
    return montecarlo.edn_ratio(four.tables, sized).select("rate", "x", "y", F.round("ratio", 5).alias("ratio"))


_GAIN = "SELECT rate, x, y, round(CASE WHEN m.v > 0 THEN 1 - b.v / m.v END, 4) AS gain FROM (SELECT rate, x, y, sqrt(mse) / a AS v FROM errs WHERE method = 'mle' AND a > 0) b JOIN (SELECT rate, x, y, sqrt(mse) / a AS v FROM errs WHERE method = 'mf' AND a > 0) m USING (rate, x, y)"


@query("improvement", _GAIN, _FOUND)
def improvement(spark, d):
    rows = montecarlo.improvement(Four(spark, d).errors().where("a > 0"), "rmse_over_a", ["rate", "x", "y"])
    return rows.select("rate", "x", "y", F.round("gain", 4).alias("gain"))


@query("mc_many_replicates")
def mc_many_replicates(spark, d):
    """A thousand permutations in blocks: errors of every method at every rate."""
    s = Setup(spark, d)
    words = [w for w, _ in montecarlo.nearest_words(s.margins, s.size, fixtures.FOUR_SHARES)]
    docs = table(spark, d, "documents").where("lang = 'en'").select("doc_id")
    return montecarlo.block_simulate(s.inc, docs, words, [0.01, 0.02, 0.05, 0.1, 0.2, 0.5], 1000, blocks=8)


def _many(spark, d):
    s = Setup(spark, d)
    tabs = montecarlo.replicate_tables(s.universe, s.inc, s.vocab, s.size, S.SEEDS, S.RATES, S.FLOOR)
    return s, tabs


_MANY = {"found_many": f"SELECT rate, x, y, 'ind' AS method, {S.IND} AS v FROM many_pairs_st UNION ALL SELECT rate, x, y, 'mf', {S.MF} FROM many_pairs_st UNION ALL SELECT rate, x, y, 'mle_approx', {S.approx()} FROM many_pairs_st UNION ALL SELECT rate, x, y, 'mle_approx_s', {S.approx(1)} FROM many_pairs_st"}


@query("large_mae", "SELECT rate, method, round(avg(abs(v - a)) / (SELECT avg(a) FROM many_exact), 6) AS mae FROM found_many JOIN many_exact USING (x, y) GROUP BY rate, method", _MANY)
def large_mae(spark, d):
    s, tabs = _many(spark, d)
    found = montecarlo.estimates(tabs, ["ind", "mf", "mle_approx", "mle_approx_s"])
    return montecarlo.normalized_mae(found, s.exact).select("rate", "method", r6(F.col("mae")).alias("mae"))


# the large experiment: all pairs of many words, several permutations, a floor under the sketches

WORDS, LARGE_RATES, RANK_RATES = 968, [0.005, 0.01, 0.02, 0.03, 0.1, 0.3], [0.005, 0.01, 0.02, 0.03, 0.1]


def _large(spark, d, rates, seeds):
    s = Setup(spark, d, top=WORDS)
    rows = s.vocab.collect()  # WORDS rows
    vocab, words = spark.createDataFrame(rows, "term string, f long"), sorted(r["term"] for r in rows)
    inc = s.inc.join(F.broadcast(vocab.select("term")), "term").persist()  # the words' postings, read by every replicate and the truth
    return vocab, tables.exact_tables(inc, vocab, s.size, words=words), montecarlo.replicate_tables(s.universe, inc, vocab, s.size, seeds, rates, S.FLOOR, words)


@query("large_experiment")
def large_experiment(spark, d):
    """Mean absolute error by mean joint count over all 468,028 pairs of 968 words, of every method at every rate, over three permutations."""
    _, exact, samples = _large(spark, d, LARGE_RATES, S.SEEDS)
    rows = montecarlo.large_errors(samples, exact)
    return rows.select("rate", "method", (F.col("pairs") / len(S.SEEDS)).cast("long").alias("pairs"), r6(F.col("error") / F.col("truth")).alias("mae"))


def _ranked_at_rates(spark, d, most: int):
    """Ranks of the exact cosines, and of the estimated ones at each rate, up to `most`."""
    _, exact, samples = _large(spark, d, RANK_RATES, [S.SEED])
    by = Window.orderBy(F.col("cosine").desc(), "x", "y")
    gold = exact.select("x", "y", F.round(measures.cosine(F.col("a"), F.col("fx"), F.col("fy")), 9).alias("cosine")).orderBy(F.col("cosine").desc(), "x", "y").limit(most)
    guess = samples.select("rate", "x", "y", F.round(measures.cosine(estimate.est_mle_approx(), F.col("fx"), F.col("fy")), 9).alias("cosine"))
    ranked = guess.withColumn("rank", F.row_number().over(Window.partitionBy("rate").orderBy(F.col("cosine").desc(), "x", "y"))).where(F.col("rank") <= most)
    return gold.select("x", "y", F.row_number().over(by).alias("g")), ranked


@query("large_topk_agreement")
def large_topk_agreement(spark, d):
    """Share of the gold top k that the estimated top k has, for k in 3..200 at each rate, over the pairs of 968 words."""
    gold, guess = _ranked_at_rates(spark, d, 200)
    meets = gold.join(guess, ["x", "y"]).groupBy("rate", F.greatest("g", "rank").alias("at")).agg(F.count("*").alias("m"))
    grid = spark.range(1, 201).select(F.col("id").alias("k"), F.explode(F.array(*map(F.lit, RANK_RATES))).alias("rate"))
    running = F.sum(F.coalesce("m", F.lit(0))).over(Window.partitionBy("rate").orderBy("k").rowsBetween(Window.unboundedPreceding, 0))
    rows = grid.join(meets.withColumnRenamed("at", "k"), ["rate", "k"], "left").withColumn("hits", running).where("k >= 3")
    return rows.select("rate", "k", r6(F.col("hits") / F.col("k")).alias("agreement"))


@query("large_precision_recall")
def large_precision_recall(spark, d):
    """Precision and recall of the top 1 % of the pairs of 968 words, for several shares of the estimated list at each rate."""
    total = WORDS * (WORDS - 1) // 2
    gold, guess = _ranked_at_rates(spark, d, total // 10)
    good = gold.where(F.col("g") <= total // 100).join(guess, ["x", "y"]).select("rate", "rank")
    shares = [(r, float(s), int(total * s)) for r in RANK_RATES for s in (0.002, 0.005, 0.01, 0.02, 0.05, 0.1)]
    cuts = spark.createDataFrame(shares, "rate double, share double, k long")
    hits = cuts.join(good, "rate", "left").groupBy("rate", "share", "k").agg(F.count(F.when(F.col("rank") <= F.col("k"), 1)).alias("hits"))
    return hits.select("rate", "share", r6(F.col("hits") / F.col("k")).alias("precision"), r6(F.col("hits") / (total // 100)).alias("recall"))


# yield of sketches against random postings

_YIELD_D, _YIELD_F, _OVERLAPS, _YIELD_RATES = 100_000, 20_000, [0.22, 0.38, 0.65, 0.80, 0.85], [0.05, 0.2, 0.5]
_YIELD = {
    "yd": f"SELECT range AS id, range < {_YIELD_F} AS hx FROM range({_YIELD_D})",
    "yo": S._values([(o,) for o in _OVERLAPS], "overlap"),
    "yr": S._values([(r,) for r in _YIELD_RATES], "rate"),
    "yn": "SELECT id, hx, row_number() OVER (ORDER BY md5('7:' || id), id) AS rid FROM yd",
    "yx": "SELECT rid, row_number() OVER (ORDER BY rid) AS rn FROM yn WHERE hx",
    "yy": f"SELECT overlap, rid, row_number() OVER (PARTITION BY overlap ORDER BY rid) AS rn FROM yn CROSS JOIN yo WHERE id >= {_YIELD_F} - overlap * {_YIELD_F} AND id < 2 * {_YIELD_F} - overlap * {_YIELD_F}",
}


@query("coverage_curve", f"SELECT overlap, rate, round(count(*) FILTER (yx.rn <= rate * {_YIELD_F} AND yy.rn <= rate * {_YIELD_F})::DOUBLE / (overlap * {_YIELD_F}), 6) AS yield, rate AS theory, round(rate * rate, 6) AS theory_random FROM yy JOIN yx ON yx.rid = yy.rid CROSS JOIN yr GROUP BY overlap, rate", _YIELD)
def coverage_curve(spark, d):
    """Share of the true intersection that two sketches share, for five overlaps of equally frequent words."""
    docs = spark.range(_YIELD_D).select(F.col("id").alias("doc_id"))
    numbered = montecarlo.numbered(docs, [7])
    x = numbered.where(F.col("doc_id") < _YIELD_F).select("rid", F.row_number().over(Window.partitionBy("rep").orderBy("rid")).alias("rx"))
    y = numbered.withColumn("overlap", F.explode(F.array(*map(F.lit, _OVERLAPS)))).where((F.col("doc_id") >= _YIELD_F - F.col("overlap") * _YIELD_F) & (F.col("doc_id") < 2 * _YIELD_F - F.col("overlap") * _YIELD_F))
    y = y.select("overlap", "rid", F.row_number().over(Window.partitionBy("rep", "overlap").orderBy("rid")).alias("ry"))
    rows = y.join(x, "rid").withColumn("rate", F.explode(F.array(*map(F.lit, _YIELD_RATES))))
    hit = F.count(F.when((F.col("rx") <= F.col("rate") * _YIELD_F) & (F.col("ry") <= F.col("rate") * _YIELD_F), 1))
    out = rows.groupBy("overlap", "rate").agg((hit / (F.first("overlap") * _YIELD_F)).alias("y"))
    return out.select("overlap", "rate", r6(F.col("y")).alias("yield"), F.col("rate").alias("theory"), r6(F.col("rate") * F.col("rate")).alias("theory_random"))


# ranked retrieval

_COS = "{a} / sqrt(fx::DOUBLE * fy)"
_GOLD = {
    "gold": f"SELECT x, y, row_number() OVER (ORDER BY round({_COS.format(a='a')}, 9) DESC, x, y)::BIGINT AS rank, round({_COS.format(a='a')}, 9) AS cosine FROM exact",
    "guess": f"SELECT x, y, row_number() OVER (ORDER BY round({_COS.format(a='(' + S.approx() + ')')}, 9) DESC, x, y)::BIGINT AS rank, round({_COS.format(a='(' + S.approx() + ')')}, 9) AS cosine FROM pairs_st",
}


def _rankings(spark, d, k: int):
    s = Setup(spark, d)
    gold = s.exact.select("x", "y", F.round(measures.cosine(F.col("a"), F.col("fx"), F.col("fy")), 9).alias("cosine"))
    guess = s.samples.select("x", "y", F.round(measures.cosine(estimate.est_mle_approx(), F.col("fx"), F.col("fy")), 9).alias("cosine"))
    return ranking.top_pairs(gold, k), ranking.top_pairs(guess, k)


@query("topk_agreement", "SELECT k.k AS k, round((SELECT count(*) FROM gold g JOIN guess e USING (x, y) WHERE g.rank <= k.k AND e.rank <= k.k)::DOUBLE / k.k, 6) AS agreement FROM (SELECT unnest(range(3, 201))::BIGINT AS k) k", _GOLD)
def topk_agreement(spark, d):
    return ranking.topk_agreement(*_rankings(spark, d, 200)).select("k", r6(F.col("agreement")).alias("agreement"))


@query("precision_recall", "SELECT share, round(hits::DOUBLE / k, 6) AS precision, round(hits::DOUBLE / 17, 6) AS recall FROM (SELECT share, k, (SELECT count(*) FROM gold g JOIN guess e USING (x, y) WHERE g.rank <= 17 AND e.rank <= k) AS hits FROM (SELECT share, greatest(1, floor(1770 * share))::BIGINT AS k FROM (VALUES (0.002::DOUBLE), (0.005::DOUBLE), (0.01::DOUBLE), (0.02::DOUBLE), (0.05::DOUBLE), (0.1::DOUBLE)) t(share)))", _GOLD)
def precision_recall(spark, d):
    total = S.TOP * (S.TOP - 1) // 2
    rows = ranking.precision_recall(*_rankings(spark, d, total // 10), total)
    return rows.select("share", r6(F.col("precision")).alias("precision"), r6(F.col("recall")).alias("recall"))


@query("pr_running", "SELECT rank, count(*) FILTER (good) OVER (ORDER BY rank ROWS UNBOUNDED PRECEDING)::BIGINT AS hits FROM (SELECT e.rank AS rank, g.rank <= 17 AS good FROM guess e JOIN gold g USING (x, y) WHERE e.rank <= 177)", _GOLD)
def pr_running(spark, d):
    """Relevant pairs found so far at each rank of the estimated list, which has at most a tenth of the pairs."""
    gold, guess = _rankings(spark, d, 177)
    good = guess.join(gold.where("rank <= 17").select("x", "y", F.lit(1).alias("good")), ["x", "y"], "left")
    return good.select("rank", F.count("good").over(Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)).alias("hits"))


@query("top_pairs", "SELECT rank, x, y, cosine AS score FROM guess WHERE rank <= 20", _GOLD)
def top_pairs(spark, d):
    return _rankings(spark, d, 20)[1]


@query("top_neighbours", "SELECT term, rank, other, score FROM (SELECT term, other, score, row_number() OVER (PARTITION BY term ORDER BY score DESC, other)::BIGINT AS rank FROM (SELECT x AS term, y AS other, cosine AS score FROM guess UNION ALL SELECT y, x, cosine FROM guess)) WHERE rank <= 5", _GOLD)
def top_neighbours(spark, d):
    s = Setup(spark, d)
    scored = s.samples.select("x", "y", F.round(measures.cosine(estimate.est_mle_approx(), F.col("fx"), F.col("fy")), 9).alias("cosine"))
    return ranking.top_neighbours(scored, 5)


@query("rank_pairs", "SELECT x, y, rank() OVER (ORDER BY a DESC)::BIGINT AS r, dense_rank() OVER (ORDER BY a DESC)::BIGINT AS dr, ntile(10) OVER (ORDER BY a DESC, x, y)::BIGINT AS tile, round(percent_rank() OVER (ORDER BY a DESC), 6) AS pr, round(cume_dist() OVER (ORDER BY a DESC), 6) AS cd, lag(a) OVER (ORDER BY a DESC, x, y)::BIGINT AS before FROM exact")
def rank_pairs(spark, d):
    by, exact = Window.orderBy(F.col("a").desc()), Window.orderBy(F.col("a").desc(), "x", "y")
    return Setup(spark, d).exact.select("x", "y", F.rank().over(by).cast("long").alias("r"), F.dense_rank().over(by).cast("long").alias("dr"), F.ntile(10).over(exact).cast("long").alias("tile"), r6(F.percent_rank().over(by)).alias("pr"), r6(F.cume_dist().over(by)).alias("cd"), F.lag("a").over(exact).alias("before"))


# planning and consistent counts

_QUERY_WORDS = ["the", "of", "and", "is"]


@query("query_pairs", f"SELECT x, y, fx, fy, round({S.approx()}, 6) AS a_hat FROM pairs_st WHERE x IN ('the', 'of', 'and', 'is') AND y IN ('the', 'of', 'and', 'is')")
def query_pairs(spark, d):
    s = Setup(spark, d)
    return planner.estimate_query_pairs(s.packed, _QUERY_WORDS, s.size).withColumn("a_hat", r6(F.col("a_hat")))


@query("plan_rarest", "SELECT row_number() OVER (ORDER BY f, term)::BIGINT AS place, term, f FROM vocab WHERE term IN ('the', 'of', 'and', 'is')")
def plan_rarest(spark, d):
    words = Setup(spark, d).vocab.where(F.col("term").isin(_QUERY_WORDS))
    return words.select(F.row_number().over(Window.orderBy("f", "term")).cast("long").alias("place"), "term", "f")


@query("plan_assoc", f"SELECT 1::BIGINT AS step, round(v, 6) AS est_rows FROM (SELECT {S.approx()} AS v FROM pairs_st WHERE x IN ('the', 'of', 'and', 'is') AND y IN ('the', 'of', 'and', 'is')) ORDER BY v LIMIT 1")
def plan_assoc(spark, d):
    s = Setup(spark, d)
    plan = planner.plan_frame(spark, planner.estimate_query_pairs(s.packed, _QUERY_WORDS, s.size))
    return plan.where("step = 1").select("step", r6(F.col("est_rows")).alias("est_rows"))


@query("plan_execute", "SELECT 1::BIGINT AS step, 'is' AS right, (SELECT count(*) FROM post a JOIN post b USING (rid) WHERE a.term = 'of' AND b.term = 'is')::BIGINT AS rows UNION ALL SELECT 2, 'the', (SELECT count(*) FROM post a JOIN post b USING (rid) JOIN post c USING (rid) WHERE a.term = 'of' AND b.term = 'is' AND c.term = 'the')::BIGINT")
def plan_execute(spark, d):
    return planner.execute_plan(Setup(spark, d).post, ["of", "is", "the"])


def _plan_sql(order: str) -> str:
    steps = " UNION ALL ".join(
        f"SELECT '{{kind}}' AS strategy, {k}::BIGINT AS step, o[{k + 1}] AS right, (SELECT count(*) FROM (SELECT rid FROM four_post WHERE list_contains(o[1:{k + 1}], term) GROUP BY rid HAVING count(*) = {k + 1}))::BIGINT AS rows FROM {order}" for k in (1, 2, 3)
    )
    return steps


_FOUR_PLANS = {
    "four_post": "SELECT inc.term, doc_id AS rid FROM inc JOIN four ON four.term = inc.term",
    "order_rare": "SELECT list(term ORDER BY f, term) AS o FROM four",
    "joint": "SELECT x, y, fx, fy, a FROM four_exact UNION ALL SELECT y, x, fy, fx, a FROM four_exact",
    "start_pair": "SELECT x, y, fx, fy FROM four_exact ORDER BY a, x, y LIMIT 1",
    "two": "SELECT CASE WHEN (fx, x) <= (fy, y) THEN [x, y] ELSE [y, x] END AS o FROM start_pair",
    "three": "SELECT list_append(any_value(o), (SELECT x FROM joint, two t WHERE list_contains(t.o, y) AND NOT list_contains(t.o, x) GROUP BY x, fx ORDER BY min(a), fx, x LIMIT 1)) AS o FROM two",
    "order_joint": "SELECT list_append(any_value(o), (SELECT x FROM joint, three t WHERE list_contains(t.o, y) AND NOT list_contains(t.o, x) GROUP BY x, fx ORDER BY min(a), fx, x LIMIT 1)) AS o FROM three",
}


@query("plans_executed", _plan_sql("order_rare").replace("{kind}", "rarest") + " UNION ALL " + _plan_sql("order_joint").replace("{kind}", "association"), _FOUR_PLANS)
def plans_executed(spark, d):
    """Rows after each join when the four words of the small experiment are joined rarest first, and by joint counts."""
    s = Setup(spark, d)
    freq = spark.createDataFrame(montecarlo.nearest_words(s.margins, s.size, fixtures.FOUR_SHARES), "term string, f long")
    inc = s.inc.join(F.broadcast(freq.select("term")), "term")
    pairs = tables.exact_tables(inc, freq, s.size).withColumn("a_hat", F.col("a").cast("double"))
    post, out = inc.select("term", F.col("doc_id").alias("rid")), None
    for kind in ("rarest", "association"):
        plan = planner.plan_frame(spark, pairs, kind).orderBy("step").collect()
        steps = planner.execute_plan(post, [*plan[0]["left"], *(r["right"] for r in plan)]).withColumn("strategy", F.lit(kind))
        out = steps if out is None else out.unionByName(steps)
    return out.select("strategy", "step", "right", "rows")


@query("table1_plan", "SELECT 'rarest_first' AS strategy, x, y, a AS rows FROM pair_hits WHERE x IN (SELECT term FROM hits ORDER BY f LIMIT 2) AND y IN (SELECT term FROM hits ORDER BY f LIMIT 2) UNION ALL SELECT * FROM (SELECT 'association', x, y, a FROM pair_hits ORDER BY a LIMIT 1)")
def table1_plan(spark, d):
    return planner.first_join_rows(*fixtures.hits_table(spark))


@query("plan_cost", "SELECT (SELECT a FROM pair_hits WHERE x = 'wC' AND y = 'wD') AS rarest_first, (SELECT min(a) FROM pair_hits) AS association, round((SELECT a FROM pair_hits WHERE x = 'wC' AND y = 'wD')::DOUBLE / (SELECT min(a) FROM pair_hits), 6) AS fewer")
def plan_cost(spark, d):
    rows = planner.first_join_rows(*fixtures.hits_table(spark)).groupBy().pivot("strategy", ["rarest_first", "association"]).agg(F.first("rows"))
    return rows.select("rarest_first", "association", r6(F.col("rarest_first") / F.col("association")).alias("fewer"))


@query("topk_depth", "SELECT x, y, CASE WHEN a > 0 THEN least(least(fx, fy), ceil(10::DOUBLE * least(fx, fy) / a)) END::DOUBLE AS depth FROM exact")
def topk_depth(spark, d):
    return Setup(spark, d).exact.select("x", "y", planner.read_depth(10, F.col("fx"), F.col("fy"), F.col("a")).alias("depth"))


_SETS = [["and"], ["is"], ["of"], ["the"], ["and", "is"], ["and", "of"], ["is", "of"], ["of", "the"], ["and", "is", "of"], ["and", "of", "the"], ["and", "is", "of", "the"]]
_MULTI = {
    "asked": "SELECT * FROM (VALUES " + ", ".join(f"({k}::BIGINT, {q!r})" for k, q in enumerate(_SETS)) + ") t(query_id, terms)",
    "members": "SELECT query_id, terms, unnest(terms) AS term FROM asked",
    "reach": "SELECT query_id, terms, min(kmax) AS n, min(f) AS fmin, count(*) AS m FROM members JOIN sk USING (term) GROUP BY query_id, terms",
    "met": "SELECT query_id, count(*) AS shared FROM (SELECT query_id, rid FROM members JOIN entries USING (term) GROUP BY query_id, rid HAVING count(*) = (SELECT m FROM reach r WHERE r.query_id = members.query_id)) GROUP BY query_id",
    "multi": "SELECT query_id, terms, n, coalesce(shared, 0)::BIGINT AS shared, least(fmin::DOUBLE, D::DOUBLE / n * coalesce(shared, 0)) AS hits FROM reach LEFT JOIN met USING (query_id) CROSS JOIN big",
}


def _multi(spark, d):
    s = Setup(spark, d)
    return planner.multiway_hits(s.packed, _SETS, s.size)


@query("multiway_hits", "SELECT query_id, n, shared, round(hits, 6) AS hits FROM multi", _MULTI)
def multiway_hits(spark, d):
    return _multi(spark, d).select("query_id", "n", "shared", r6(F.col("hits")).alias("hits"))


_MONO = "SELECT a.query_id, min(b.hits) AS hits FROM multi a JOIN multi b ON len(list_intersect(a.terms, b.terms)) = len(b.terms) GROUP BY a.query_id"


@query("monotone_hits", f"SELECT query_id, round(hits, 6) AS hits FROM ({_MONO})", _MULTI)
def monotone_hits(spark, d):
    return planner.monotone_hits(_multi(spark, d)).select("query_id", r6(F.col("hits")).alias("hits"))


_RAW = {"raw": "SELECT query_id, terms, D::DOUBLE / n * shared AS hits FROM multi CROSS JOIN big", "held": f"SELECT query_id, terms, h.hits FROM multi JOIN ({_MONO}) h USING (query_id)"}
_VIOLATED = "(SELECT count(*) FROM {t} a JOIN {t} b ON len(list_intersect(a.terms, b.terms)) = len(b.terms) AND len(b.terms) < len(a.terms) AND b.hits < a.hits)::BIGINT"


@query("monotonicity", f"SELECT {_VIOLATED.format(t='raw')} AS before, {_VIOLATED.format(t='held')} AS after", {**_MULTI, **_RAW})
def monotonicity(spark, d):
    """Pairs of word sets in which the subset has fewer hits: as sketches say, and once counts are made consistent."""
    hits = _multi(spark, d)
    raw = hits.withColumn("hits", F.lit(float(Setup(spark, d).size)) / F.col("n") * F.col("shared"))
    after = planner.monotonicity_violations(planner.monotone_hits(hits)).select(F.col("violations").alias("after"))
    return planner.monotonicity_violations(raw).select(F.col("violations").alias("before")).join(F.broadcast(after))


# space and work

@query("space_report", "SELECT (SELECT sum(f) FROM vocab)::BIGINT AS postings, (SELECT sum(s) FROM sized)::BIGINT AS entries, round((SELECT sum(s) FROM sized)::DOUBLE / (SELECT sum(f) FROM vocab), 6) AS share, (SELECT sum(s) FROM sized)::BIGINT * 8 AS bytes, round((SELECT sum(f) FROM vocab)::DOUBLE * 8 / D * 1e9 / 1e9, 3) AS gb_per_billion FROM big")
def space_report(spark, d):
    s = Setup(spark, d)
    sums = sketch.sizes(s.vocab, s.policy).agg(F.sum("f").alias("postings"), F.sum("s").alias("entries"))
    return sums.select("postings", "entries", r6(F.col("entries") / F.col("postings")).alias("share"), (F.col("entries") * 8).alias("bytes"), F.round(F.col("postings") * 8 / F.lit(s.size), 3).alias("gb_per_billion"))


@query("work_report", "SELECT sum(a.s + b.s)::BIGINT AS held, sum(nx + ny)::BIGINT AS used, sum(least(25, sx + sy))::BIGINT AS used_by_resemblance FROM (SELECT p.x, p.y, p.sx, p.sy FROM fixed_pairs p) q JOIN fixed_sk a ON a.term = q.x JOIN fixed_sk b ON b.term = q.y JOIN (SELECT p.x, p.y, (SELECT count(*) FROM fixed_entries e WHERE e.term = p.x AND e.rid <= p.n) AS nx, (SELECT count(*) FROM fixed_entries e WHERE e.term = p.y AND e.rid <= p.n) AS ny FROM fixed_pairs p) c ON c.x = q.x AND c.y = q.y")
def work_report(spark, d):
    """Sketch entries that pairs hold, that sample tables use, and that resemblance of the same sketches uses at most."""
    s = Setup(spark, d, policy=sketch.FixedSize(25))
    side = lambda c: s.packed.select(F.col("term").alias(c), F.col("s").alias(f"s{c}"))
    rows = s.samples.join(side("x"), "x").join(side("y"), "y")
    return rows.agg(F.sum(F.col("sx") + F.col("sy")).alias("held"), F.sum(F.col("nx") + F.col("ny")).alias("used"), F.sum(F.least(F.lit(25), F.col("sx") + F.col("sy"))).cast("long").alias("used_by_resemblance"))


# other collections

def _association(key: str, inc: str, universe: str, top: int = 25, min_len: int = 1):
    extra = {
        "wx_inc": inc, "wx_big": f"SELECT count(*)::BIGINT AS D FROM ({universe})",
        "wx_ids": f"SELECT doc_id, row_number() OVER (ORDER BY md5('7:' || doc_id), doc_id) AS rid FROM ({universe})",
        "wx_vocab": f"SELECT term, count(*)::BIGINT AS f FROM wx_inc GROUP BY term ORDER BY f DESC, term LIMIT {top}",
        "wx_post": "SELECT i.term, d.rid FROM wx_inc i JOIN wx_vocab v ON v.term = i.term JOIN wx_ids d ON d.doc_id = i.doc_id",
        "wx_sk": "SELECT term, f, max(rid) AS kmax FROM (SELECT p.term, f, rid, row_number() OVER (PARTITION BY p.term ORDER BY rid) AS rn, least(f, greatest(20, ceil(0.1::DOUBLE * f))) AS s FROM wx_post p JOIN wx_vocab v ON v.term = p.term) WHERE rn <= s GROUP BY term, f",
        "wx_pairs": "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, least(a.kmax, b.kmax)::BIGINT AS n FROM wx_sk a JOIN wx_sk b ON a.term < b.term",
    }
    cells = S._cells("wx_pairs", "wx_post")
    extra |= {k: v.replace("CROSS JOIN big", "CROSS JOIN wx_big") for k, v in cells.items()}
    extra["wx_true"] = "SELECT p.term AS x, q.term AS y, count(*)::BIGINT AS a FROM wx_post p JOIN wx_post q ON p.rid = q.rid AND p.term < q.term GROUP BY ALL"

    @query(f"assoc_{key}", f"SELECT x, y, fx, fy, n, s11, coalesce(a, 0)::BIGINT AS a, round({S.approx()}, 6) AS a_hat FROM wx_pairs_st LEFT JOIN wx_true USING (x, y)", extra)
    def run(spark, d):
        s = Setup(spark, d, key=key, top=top, min_len=min_len)
        return s.samples.join(s.exact.select("x", "y", "a"), ["x", "y"]).select("x", "y", "fx", "fy", "n", "s11", "a", r6(estimate.est_mle_approx()).alias("a_hat"))

    return run


_WORDS = "SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS term FROM ({docs})"
_association("basket", "SELECT DISTINCT l_orderkey AS doc_id, l_partkey::VARCHAR AS term FROM lineitem", "SELECT o_orderkey AS doc_id FROM orders")
_association("basket_brand", "SELECT DISTINCT l_orderkey AS doc_id, p_brand AS term FROM lineitem JOIN part ON p_partkey = l_partkey", "SELECT o_orderkey AS doc_id FROM orders")
_association("user_event", "SELECT DISTINCT user_id AS doc_id, w AS term FROM (SELECT user_id, unnest([event_type, 'k=' || (props::JSON ->> '$.k')]) AS w FROM events) WHERE w IS NOT NULL", "SELECT DISTINCT user_id AS doc_id FROM events")
_association("conv", _WORDS.format(docs="SELECT conv_id AS doc_id, text FROM conversations"), "SELECT DISTINCT conv_id AS doc_id FROM conversations")
_association("bench", _WORDS.format(docs="SELECT item_id AS doc_id, text FROM benchmark"), "SELECT item_id AS doc_id FROM benchmark")
_association("docs", _WORDS.format(docs="SELECT doc_id, text FROM documents"), "SELECT doc_id FROM documents")
_association("doc_label", _WORDS.format(docs="SELECT doc_id, text FROM documents SEMI JOIN labels USING (doc_id)") + " UNION ALL SELECT DISTINCT doc_id, 'quality=1' FROM labels WHERE quality = 1 UNION ALL SELECT DISTINCT doc_id, 'toxic=1' FROM labels WHERE toxic = 1", "SELECT DISTINCT doc_id FROM labels")
_association("vec_dim", "SELECT vec_id AS doc_id, 'd' || lpad((i - 1)::VARCHAR, 4, '0') AS term FROM (SELECT vec_id, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS i FROM embeddings) WHERE v > 0", "SELECT vec_id AS doc_id FROM embeddings")


_NEAR = {
    "nd_words": f"SELECT DISTINCT doc_id, ('0x' || md5('7:' || w)[1:15])::BIGINT AS h FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{S.LETTERS}')) AS w FROM documents)",
    "nd_sketch": "SELECT doc_id, list(h ORDER BY h)[1:64] AS ids FROM nd_words GROUP BY doc_id",
    "nd_class": "SELECT ids, min(doc_id) AS rep FROM nd_sketch GROUP BY ids",
    "nd_pairs": "SELECT a.rep AS x, b.rep AS y, a.ids AS ix, b.ids AS iy, list_sort(list_distinct(list_concat(a.ids, b.ids)))[1:64] AS u FROM nd_class a JOIN nd_class b ON a.rep < b.rep AND len(list_intersect(a.ids, b.ids)) >= 0.7 * greatest(len(a.ids), len(b.ids))",
    "nd_scored": "SELECT x, y, len(list_intersect(list_intersect(u, ix), iy))::DOUBLE / len(u) AS r FROM nd_pairs",
}


@query("near_duplicates", "SELECT x, y, round(r, 6) AS resemblance FROM nd_scored WHERE r >= 0.8 UNION ALL SELECT rep, doc_id, 1.0::DOUBLE FROM nd_sketch JOIN nd_class USING (ids) WHERE doc_id > rep", _NEAR)
def near_duplicates(spark, d):
    return resemblance.near_duplicates(table(spark, d, "documents")).withColumn("resemblance", r6(F.col("resemblance")))


# built-in sketches as controls

@query("baseline_theta")
def baseline_theta(spark, d):
    """Joint counts by intersecting built-in theta sketches, beside the exact ones."""
    s = Setup(spark, d)
    packed = s.post.groupBy("term").agg(F.expr("theta_sketch_agg(rid, 12)").alias("t"))
    x, y = packed.select(F.col("term").alias("x"), F.col("t").alias("tx")), packed.select(F.col("term").alias("y"), F.col("t").alias("ty"))
    rows = x.join(y, F.col("x") < F.col("y")).select("x", "y", F.expr("theta_sketch_estimate(theta_intersection(tx, ty))").cast("double").alias("a_hat"))
    return rows.join(s.exact.select("x", "y", "a"), ["x", "y"])


@query("baseline_hll")
def baseline_hll(spark, d):
    """Joint counts by inclusion and exclusion on distinct-count sketches, beside the exact ones."""
    s = Setup(spark, d)
    packed = s.post.groupBy("term").agg(F.hll_sketch_agg("rid", 12).alias("h"))
    x, y = packed.select(F.col("term").alias("x"), F.col("h").alias("hx")), packed.select(F.col("term").alias("y"), F.col("h").alias("hy"))
    union = F.hll_sketch_estimate(F.hll_union("hx", "hy"))
    rows = x.join(y, F.col("x") < F.col("y")).select("x", "y", (F.hll_sketch_estimate("hx") + F.hll_sketch_estimate("hy") - union).cast("double").alias("a_hat"))
    return rows.join(s.exact.select("x", "y", "a"), ["x", "y"])


def corpora(spark, d):
    """The keys of all collections with their universes and incidences."""
    return {key: corpus(spark, d, key) for key in ("docs", "docs_en", "pages", "conv", "bench", "basket", "basket_brand", "user_event", "doc_label", "vec_dim")}
