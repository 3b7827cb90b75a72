"""Worked example, exactness, invariants and plans."""

import math

import pytest
from pyspark.sql import functions as F

from cooccur.operators import estimate, measures, montecarlo, numbering, postings, sketch, tables, theory, tokens
from cooccur.plans import planner
from cooccur.plans.registry import Setup
from cooccur.sources import fixtures

SF = "/root/testdata/sf0.001"


def worked(spark):
    post = fixtures.worked_postings(spark)
    freq = postings.margins(post.select("term", F.col("rid").alias("doc_id")))
    return tables.sample_tables(sketch.sketch(post, freq, sketch.FixedSize(7)), 36)


def test_worked_example(spark):
    names = ["mf", "mle", "mle_int", "mle_ratio", "mle_approx", "mle_approx_s", "ind"]
    row = estimate.estimate(worked(spark), names, "wide").first()
    assert (row.n, row.nx, row.ny) == (18, 7, 5)
    assert (row.s11, row.s10, row.s01, row.s00) == (2, 5, 3, 8)
    expected = {"mf": 4, "mle": 3.713453, "mle_int": 3, "mle_ratio": 3, "mle_approx": 3.666667, "mle_approx_s": 4.125, "ind": 3.361111}
    for name, value in expected.items():
        assert row[name] == pytest.approx(value, abs=1e-5), name


def test_worked_variances(spark):
    df = spark.createDataFrame([(5, 11, 11, 36, 18)], "a long, fx long, fy long, D long, n long")
    a, fx, fy, d, n = (F.col(c) for c in ("a", "fx", "fy", "D", "n"))
    row = df.select(theory.var_mf(a, d, n).alias("mf"), theory.var_mf_wr(a, d, n).alias("r"), theory.var_mle(a, fx, fy, d, d / n).alias("mle"), measures.resemblance(a, fx, fy).alias("R")).first()
    assert [round(v, 6) for v in row] == [4.428571, 8.611111, 1.706587, round(5 / 17, 6)]


def test_score_root_is_near_the_ratio_root(spark):
    assert estimate.mle_score(worked(spark)).first().a_hat == pytest.approx(3.7135 - 0.5, abs=0.2)


def test_no_evidence(spark):
    df = spark.createDataFrame([(5, 4, 30, 6, 0, 0, 0, 0, 0, 6)], "fx long, fy long, D long, n long, nx long, ny long, s11 long, s10 long, s01 long, s00 long").withColumns({"x": F.lit("x"), "y": F.lit("y")})
    row = estimate.estimate(df, ["mle_approx"]).first()
    assert row.a_hat is None and row.status == "no_evidence"


@pytest.mark.parametrize("cells", [(3, 0, 0, 5), (0, 4, 2, 9), (2, 0, 3, 4), (1, 1, 1, 0)])
def test_estimates_are_symmetric(spark, cells):
    s11, s10, s01, s00 = cells
    n = sum(cells)
    rows = [("x", 12, 9, 40, n, s11, s10, s01, s00), ("y", 9, 12, 40, n, s11, s01, s10, s00)]
    df = spark.createDataFrame(rows, "k string, fx long, fy long, D long, n long, s11 long, s10 long, s01 long, s00 long")
    for method in ("mle", "mle_approx", "mle_int", "mle_wr", "mle_s"):
        found = [r.v for r in df.select(estimate.METHODS[method]().alias("v")).collect()]
        assert found[0] == pytest.approx(found[1], rel=1e-6, abs=1e-6), method


def test_integer_estimate_is_the_likeliest(spark):
    s = Setup(spark, SF, top=20)
    best = {(r.x, r.y): r.a_hat for r in estimate.mle_argmax(s.samples).collect()}
    for r in s.samples.withColumn("v", estimate.est_mle_int()).collect():
        assert r.v == best[r.x, r.y]


def test_sample_table_invariants(spark):
    s = Setup(spark, SF, top=25)
    sizes = {r.term: r.s for r in sketch.sizes(s.vocab, s.policy).collect()}
    for r in s.samples.collect():
        assert min(r.s11, r.s10, r.s01, r.s00) >= 0 and r.s11 + r.s10 + r.s01 + r.s00 == r.n
        assert r.nx <= sizes[r.x] and r.ny <= sizes[r.y]
        assert r.nx == sizes[r.x] or r.ny == sizes[r.y]


def test_full_sketches_give_exact_counts(spark):
    s = Setup(spark, SF, top=20, policy=sketch.FullSize())
    exact = {(r.x, r.y): r.a for r in s.exact.collect()}
    for r in s.samples.withColumn("v", estimate.est_mle()).collect():
        assert r.v == pytest.approx(exact[r.x, r.y], abs=1e-6)


@pytest.mark.parametrize("method", ["hash_rank", "bijection"])
def test_numbering_is_a_bijection(spark, method):
    ids = numbering.assign_ids(spark.range(1, 778).select((F.col("id") - 1).alias("doc_id")), 3, method)
    assert sorted(r.rid for r in ids.collect()) == list(range(1, 778))


def test_prefilter_and_merge_change_nothing(spark):
    s = Setup(spark, SF, top=25)
    plain = {r.term: r.ids for r in s.packed.collect()}
    assert plain == {r.term: r.ids for r in sketch.prefiltered_sketch(s.post, s.vocab, s.policy, s.size, slack=0.01).collect()}


def test_window_group_limit_and_no_python(spark):
    s = Setup(spark, SF, policy=sketch.FixedSize(25))
    plan = s.packed._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan
    candidates = tables.sample_tables(s.packed, s.size, "candidates").withColumn("v", estimate.est_mle())
    plan = candidates._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan
    scan = [x for x in plan.splitlines() if "ReadSchema" in x]
    assert not scan or all("n_chars" not in x for x in scan)


def test_hits_table_plan(spark):
    rows = {r.strategy: r.rows for r in planner.first_join_rows(*fixtures.hits_table(spark)).collect()}
    assert rows == {"rarest_first": 504_000, "association": 120_000}


def test_monte_carlo_behaves_as_reported(spark):
    s = Setup(spark, "/root/testdata/sf0.01")
    words = [w for w, _ in montecarlo.nearest_words(s.margins, s.size, fixtures.FOUR_SHARES)]
    out = montecarlo.block_simulate(s.inc, s.universe, words, [0.05, 0.2], 400, blocks=4).collect()
    err = lambda m, rate: sum(r.rmse_over_a for r in out if r.method == m and r.rate == rate)
    for rate in (0.05, 0.2):
        assert err("mle", rate) < err("mf", rate)
        assert err("mle_approx", rate) == pytest.approx(err("mle", rate), rel=0.35)
    assert err("mle", 0.2) < err("mle", 0.05)
    for r in out:
        assert r.mse == pytest.approx(r["var"] + r.bias**2, rel=1e-6, abs=1e-9)


def test_critical_rates(spark):
    rows = {(r.setting, r.D): r.rate for r in fixtures.rate_curve(spark).select("setting", "D", theory.critical_rate(F.col("a"), F.col("fx"), F.col("fy"), F.col("D")).alias("rate")).collect()}
    assert rows["D/100", 10**10] == pytest.approx(7.56e-6, rel=1e-2)
    assert rows["D/10000", 10**6] == pytest.approx(0.8832, rel=1e-3)


def test_empty_corpus_and_null_texts(spark):
    docs = spark.createDataFrame([(0, None), (1, ""), (2, "a b a")], "doc_id long, text string")
    assert {(r.term, r.doc_id) for r in tokens.incidence(docs).collect()} == {("a", 2), ("b", 2)}
    assert tokens.incidence(docs.limit(0)).count() == 0


def test_monotone_hits(spark):
    s = Setup(spark, SF)
    hits = planner.multiway_hits(s.packed, [["the"], ["of"], ["of", "the"], ["and", "of", "the"]], s.size)
    assert planner.monotonicity_violations(planner.monotone_hits(hits)).first().violations == 0
    assert all(not math.isnan(r.hits) for r in hits.collect())
