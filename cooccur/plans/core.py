"""Index, sketches, tables, estimators and measures as queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from cooccur.operators import estimate, measures, numbering, postings, resemblance, sketch, tables, theory, tokens
from cooccur.plans import sql as S
from cooccur.plans.registry import Setup, listed, query, r6
from cooccur.sources import fixtures
from cooccur.sources.tables import table

PAIR = ("x", "y")


# index and sampling

@query("incidence_docs", "SELECT term, doc_id FROM inc_all")
def incidence_docs(spark, d):
    return tokens.incidence(table(spark, d, "documents"))


@query("incidence_basket", "SELECT DISTINCT l_partkey::VARCHAR AS term, l_orderkey AS doc_id FROM lineitem")
def incidence_basket(spark, d):
    return tokens.incidence_from_columns(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


@query("margins_docs", "SELECT term, count(*)::BIGINT AS f FROM inc_all GROUP BY term")
def margins_docs(spark, d):
    return postings.margins(tokens.incidence(table(spark, d, "documents")))


@query("corpus_sizes", "SELECT 'documents' AS corpus, count(*)::BIGINT AS D FROM documents UNION ALL SELECT 'conversations', count(DISTINCT conv_id)::BIGINT FROM conversations")
def corpus_sizes(spark, d):
    docs = table(spark, d, "documents").agg(F.count("*").alias("D")).select(F.lit("documents").alias("corpus"), "D")
    conv = table(spark, d, "conversations").agg(F.count_distinct("conv_id").alias("D")).select(F.lit("conversations").alias("corpus"), "D")
    return docs.unionByName(conv)


@query("doc_ids_hash", "SELECT doc_id, row_number() OVER (ORDER BY md5('7:' || doc_id), doc_id)::BIGINT AS rid FROM documents")
def doc_ids_hash(spark, d):
    return numbering.assign_ids(table(spark, d, "documents"), 7)


_STEP = f"((7::BIGINT * 104729 + r * 7919 + 1) * {numbering.FACTOR}) % {numbering.MODULUS}"
_WALK = {
    "rec_walk": f"""SELECT doc_id, doc_id AS pos, 0::BIGINT AS r, (SELECT count(*) FROM documents)::BIGINT AS n FROM documents UNION ALL
        SELECT doc_id, CASE WHEN (((v * v + top) % {numbering.MODULUS}) >> 16) % 2 = 1 THEN mirror ELSE pos END, r + 1, n FROM (
            SELECT *, ((top % {numbering.MODULUS}) * {numbering.FACTOR} + k) % {numbering.MODULUS} AS v FROM (
                SELECT *, greatest(pos, mirror) AS top FROM (
                    SELECT *, (((k * {numbering.FACTOR}) % {numbering.MODULUS} * 31 + k - pos) % n + n) % n AS mirror FROM (SELECT *, {_STEP} AS k FROM rec_walk WHERE r < {numbering.ROUNDS}))))""",
}


@query("doc_ids_bijection", f"SELECT doc_id, pos + 1 AS rid FROM rec_walk WHERE r = {numbering.ROUNDS}", _WALK)
def doc_ids_bijection(spark, d):
    return numbering.assign_ids(table(spark, d, "documents"), 7, "bijection")


@query("dense_rank_by_range", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey)::BIGINT AS place FROM orders")
def dense_rank_by_range(spark, d):
    return numbering.dense_rank_by_range(table(spark, d, "orders").select("o_orderkey"), "o_orderkey", "place")


@query("postings_packed", "SELECT term, string_agg(rid::VARCHAR, ',' ORDER BY rid) AS rids FROM post GROUP BY term")
def postings_packed(spark, d):
    return listed(postings.packed(Setup(spark, d).post), "rids")


def _sketch(name: str, sk: str, policy):
    @query(name, f"SELECT term, f, s, kmax, ids FROM {sk}")
    def run(spark, d):
        return listed(Setup(spark, d, policy=policy).packed)

    return run


_sketch("sketch_fixed", "fixed_sk", sketch.FixedSize(25))
_sketch("sketch_rate_floor", "sk", sketch.RateWithFloor(S.RATE, S.FLOOR))


@query("sketch_per_word", "SELECT term, f, s, kmax, ids FROM word_sk")
def sketch_per_word(spark, d):
    s = Setup(spark, d)
    wanted = s.vocab.select("term", (5 + 3 * F.length("term")).cast("long").alias("s"))
    return listed(sketch.sketch(s.post, s.vocab, sketch.ExplicitSizes(wanted)))


@query("sketch_full_equals_exact", "SELECT x, y, fx, fy, a::DOUBLE AS a_hat FROM exact")
def sketch_full_equals_exact(spark, d):
    """At full size the list that ends first is seen whole, so the range of a has one value."""
    s = Setup(spark, d, policy=sketch.FullSize())
    return s.samples.select("x", "y", "fx", "fy", r6(estimate.est_mle()).alias("a_hat"))


_CV_RATE = "1 / (1 + 0.25::DOUBLE * (0.05::DOUBLE * f) * (0.05::DOUBLE * f) * (1 / (0.05::DOUBLE * f) + 1 / (f - 0.05::DOUBLE * f) + 1 / (f - 0.05::DOUBLE * f) + 1 / (D - f - f + 0.05::DOUBLE * f)))"


@query("sketch_cv_size", f"SELECT term, f, least(f, greatest(1, ceil(({_CV_RATE}) * f)))::BIGINT AS s FROM vocab CROSS JOIN big WHERE D - 2 * f + 0.05 * f > 0")
def sketch_cv_size(spark, d):
    s = Setup(spark, d)
    return sketch.sizes(s.vocab.where(F.lit(s.size) - 2 * F.col("f") + 0.05 * F.col("f") > 0), sketch.SizeForCv(0.5, s.size))


@query("sketch_prefiltered", "SELECT term, f, s, kmax, ids FROM sk")
def sketch_prefiltered(spark, d):
    s = Setup(spark, d)
    return listed(sketch.prefiltered_sketch(s.post, s.vocab, s.policy, s.size))


@query("sketch_merge", "SELECT term, f, s, kmax, ids FROM fixed_sk")
def sketch_merge(spark, d):
    """Sketches of two halves of the collection, merged."""
    s = Setup(spark, d)
    halves = []
    for part in (0, 1):
        post = s.post.where(F.col("rid") % 2 == part)
        halves.append(sketch.sketch(post, postings.margins(post), sketch.FixedSize(25)))
    return listed(sketch.merge_sketches(*halves, 25))


@query("document_sample_tables", "SELECT term, count(*)::BIGINT AS k FROM post WHERE rid <= 100 GROUP BY term")
def document_sample_tables(spark, d):
    s = Setup(spark, d)
    words = s.inc.join(F.broadcast(s.vocab.select("term")), "term")
    return postings.document_sample(words, s.ids, 100).groupBy("term").agg(F.count("*").alias("k"))


def _drawn(s: Setup):
    sized = sketch.sizes(s.vocab, s.policy)
    rows = postings.postings_sample(s.post, F.col("s"), S.SEED, sized)
    pairs = tables.all_pairs(s.vocab).join(tables.shared(rows, "rid"), ["x", "y"], "left").withColumn("found", F.coalesce("a", F.lit(0)).cast("long"))
    side = lambda c: sized.select(F.col("term").alias(c), F.col("s").alias(f"s{c}"))
    return pairs.join(side("x"), "x").join(side("y"), "y")


@query("postings_sample_intersection", "SELECT x, y, found FROM drawn_pairs")
def postings_sample_intersection(spark, d):
    return _drawn(Setup(spark, d)).select("x", "y", "found")


# tables

@query("exact_tables_docs", "SELECT x, y, fx, fy, D, a, fx - a AS b, fy - a AS c, D - fx - fy + a AS d_none FROM exact")
def exact_tables_docs(spark, d):
    return Setup(spark, d).exact


@query("complete_table", "SELECT x, y, a, fx - a AS b, fy - a AS c, D - fx - fy + a AS d_none FROM four_published")
def complete_table(spark, d):
    return tables.complete_table(fixtures.four_words(spark), "a").select("x", "y", "a", "b", "c", "d_none")


_ST = "x, y, fx, fy, D, n, nx, ny, s11, s10, s01, s00"


@query("sample_tables_docs", f"SELECT {_ST} FROM pairs_st")
def sample_tables_docs(spark, d):
    return Setup(spark, d).samples


@query("sample_tables_enum", f"SELECT {_ST} FROM pairs_st")
def sample_tables_enum(spark, d):
    s = Setup(spark, d)
    return tables.sample_tables_enumerated(s.post, s.samples.select("x", "y", "fx", "fy", "n"), s.size)


_WORKED = f"SELECT x, y, n, nx, ny, s11, s10, s01, s00, round({S.MF}, 6) AS mf, round({S.approx()}, 6) AS mle_approx, round({S.approx(1)}, 6) AS mle_approx_s, round({S.IND}, 6) AS ind, round(a_hat, 6) AS mle FROM worked_st JOIN roots USING (x, y, fx, fy, D, n, s11, s10, s01, s00)"


@query("worked_example", _WORKED, S.bisected("worked_st", S.RATIO_UP, *S.FEASIBLE))
def worked_example(spark, d):
    post = fixtures.worked_postings(spark)
    packed = sketch.sketch(post, postings.margins(post.select("term", F.col("rid").alias("doc_id"))), sketch.FixedSize(fixtures.WORKED_SIZE))
    st = estimate.estimate(tables.sample_tables(packed, fixtures.WORKED_DOCUMENTS), ["mf", "mle_approx", "mle_approx_s", "ind", "mle"], "wide")
    return st.select("x", "y", "n", "nx", "ny", "s11", "s10", "s01", "s00", *(r6(F.col(c)).alias(c) for c in ("mf", "mle_approx", "mle_approx_s", "ind", "mle")))


@query("sample_tables_full_horizon", f"SELECT {_ST} FROM reach_pairs_st")
def sample_tables_full_horizon(spark, d):
    s = Setup(spark, d)
    return tables.sample_tables(s.packed, s.size, full_lists_reach_end=True)


def _doc_tables(s: Setup):
    return tables.sample_tables_from_documents(s.inc, s.ids, s.vocab, 100, s.size)


@query("tables_doc_sample", f"SELECT {_ST} FROM doc_pairs_st")
def tables_doc_sample(spark, d):
    return _doc_tables(Setup(spark, d))


@query("candidate_pairs", f"SELECT {_ST} FROM pairs_st WHERE s11 > 0")
def candidate_pairs(spark, d):
    s = Setup(spark, d)
    return tables.sample_tables(s.packed, s.size, "candidates")


@query("all_pairs_count", "SELECT count(*)::BIGINT AS pairs FROM vocab a JOIN vocab b ON a.term < b.term")
def all_pairs_count(spark, d):
    return tables.all_pairs(Setup(spark, d).vocab).agg(F.count("*").alias("pairs"))


# estimators

def _estimator(name: str, expression: str, column, source: str = "pairs_st", extra=None):
    @query(name, f"SELECT x, y, round({expression}, 6) AS a_hat FROM {source}", extra)
    def run(spark, d):
        return Setup(spark, d).samples.select("x", "y", r6(column()).alias("a_hat"))

    return run


_estimator("est_mf", S.MF, estimate.est_margin_free)
_estimator("est_ind", S.IND, estimate.est_independence)
_estimator("est_mle_approx", S.approx(), estimate.est_mle_approx)
_estimator("est_mle_approx_smoothed", S.approx(1), lambda: estimate.est_mle_approx(1.0))
_estimator("est_mf_smoothed", "D::DOUBLE / (n + 4) * (s11 + 1)", lambda: estimate.est_margin_free(1.0))
_estimator("est_mle", "a_hat", estimate.est_mle, "roots", S.MLE)
_estimator("est_mle_int", "a_hat", estimate.est_mle_int, "best", S.argmax("pairs_st"))
_estimator("est_mle_ratio", "a_hat", estimate.est_mle_ratio, "best", S.argmax("pairs_st"))
_estimator("est_mle_wr", "a_hat", estimate.est_mle_wr, "roots", S.bisected("pairs_st", S.smoothed_up(0), "greatest(0, fx + fy - D)", "least(fx, fy)"))
_estimator("est_mle_smoothed", "a_hat", lambda: estimate.est_mle_wr(1.0), "roots", S.bisected("pairs_st", S.smoothed_up(1), "greatest(0, fx + fy - D)", "least(fx, fy)"))


@query("est_mf_table", "SELECT x, y, round(D::DOUBLE / n * s11, 6) AS a, round(D::DOUBLE / n * s10, 6) AS b, round(D::DOUBLE / n * s01, 6) AS c, round(D::DOUBLE / n * s00, 6) AS d FROM pairs_st")
def est_mf_table(spark, d):
    return Setup(spark, d).samples.select("x", "y", *(r6(c).alias(k) for k, c in estimate.mf_cells().items()))


_VAR_R = "{m} * (1::DOUBLE / (1::DOUBLE / {a} + 1::DOUBLE / (D - {a})))"


@query("est_mf_wr", f"SELECT x, y, round({S.MF}, 6) AS a_hat, round({_VAR_R.format(m='D::DOUBLE / n', a='a')}, 6) AS variance FROM pairs_st JOIN exact USING (x, y, fx, fy, D) WHERE a > 0")
def est_mf_wr(spark, d):
    s = Setup(spark, d)
    rows = s.samples.join(s.exact.where("a > 0").select("x", "y", "a"), ["x", "y"])
    return rows.select("x", "y", r6(estimate.est_margin_free()).alias("a_hat"), r6(theory.var_mf_wr(F.col("a"), F.col("D"), F.col("n"))).alias("variance"))


@query("est_mle_argmax", "SELECT x, y, a_hat::BIGINT AS a_hat FROM best", S.argmax("pairs_st"))
def est_mle_argmax(spark, d):
    return estimate.mle_argmax(Setup(spark, d).samples)


@query("est_mle_score")
def est_mle_score(spark, d):
    return estimate.mle_score(Setup(spark, d).samples).withColumn("a_hat", r6(F.col("a_hat")))


_GT = {
    "counts_of": "SELECT s11, count(*)::BIGINT AS m FROM pairs_st GROUP BY s11",
    "adjusted": "SELECT a.s11, CASE WHEN b.m IS NULL THEN a.s11::DOUBLE ELSE (a.s11 + 1) * b.m / a.m END AS adj FROM counts_of a LEFT JOIN counts_of b ON b.s11 = a.s11 + 1",
}


@query("est_good_turing", "SELECT x, y, round(least(fx, fy, D::DOUBLE / n * adj), 6) AS a_hat FROM pairs_st JOIN adjusted USING (s11)", _GT)
def est_good_turing(spark, d):
    return estimate.good_turing(Setup(spark, d).samples).select("x", "y", r6(F.col("a_hat")).alias("a_hat"))


@query("cubic_coefficients", """SELECT x, y, n::DOUBLE AS c3, round(a_hat, 6) AS root, abs(round(((n * a_hat + c2) * a_hat + c1) * a_hat + c0, 3)) < 1e-5 * (1 + abs(c0) + abs(c1 * a_hat)) AS vanishes FROM (
    SELECT *, s10 * s01 - s10 * v - s01 * u + r * (s10 + s01) - (u + v) * (s00 + s11) + s11 * m AS c2, r * (s10 * s01 - s10 * v - s01 * u) + u * v * (s00 + s11) - (u + v) * s11 * m AS c1, u * v * s11 * m AS c0
    FROM (SELECT *, fx + 1.0::DOUBLE AS u, fy + 1.0::DOUBLE AS v, (D - fx - fy)::DOUBLE AS r, (D - fx - fy - s00)::DOUBLE AS m FROM roots)) WHERE s11 > 0 AND a_hat > s11 AND a_hat < least(fx - s10, fy - s01)""", S.MLE)
def cubic_coefficients(spark, d):
    rows = Setup(spark, d).samples.withColumn("root", estimate.est_mle()).withColumns(estimate.cubic_coefficients())
    lo, hi = estimate.feasible_range()
    a = F.col("root")
    value = ((F.col("c3") * a + F.col("c2")) * a + F.col("c1")) * a + F.col("c0")
    inside = rows.where((F.col("s11") > 0) & (a > F.col("s11")) & (a < hi))
    return inside.select("x", "y", "c3", r6(a).alias("root"), (F.abs(F.round(value, 3)) < 1e-5 * (1 + F.abs("c0") + F.abs(F.col("c1") * a))).alias("vanishes"))


@query("resemblance_exact", "SELECT x, y, round(a::DOUBLE / (fx + fy - a), 6) AS r FROM exact")
def resemblance_exact(spark, d):
    return Setup(spark, d).exact.select("x", "y", r6(measures.resemblance(F.col("a"), F.col("fx"), F.col("fy"))).alias("r"))


# sketches of the same size, whose words may have fewer entries than it
_RS = {
    "fixed_union": "SELECT p.x, p.y, u.rid, count(*) AS c FROM (SELECT x, y FROM fixed_pairs) p JOIN fixed_entries u ON u.term = p.x OR u.term = p.y GROUP BY p.x, p.y, u.rid",
    "fixed_first": "SELECT x, y, c FROM (SELECT *, row_number() OVER (PARTITION BY x, y ORDER BY rid) AS rn FROM fixed_union) WHERE rn <= 25",
    "fixed_r": "SELECT x, y, count(*) FILTER (c = 2)::DOUBLE / count(*) AS r FROM fixed_first GROUP BY x, y",
}


def _equal_sizes(spark, d):
    s = Setup(spark, d, policy=sketch.FixedSize(25))
    return resemblance.resemblance_sketch(s.packed, tables.all_pairs(s.vocab), 25)


@query("resemblance_sketch", "SELECT x, y, round(r, 6) AS r_s FROM fixed_r", _RS)
def resemblance_sketch(spark, d):
    return _equal_sizes(spark, d).select("x", "y", r6(F.col("r_s")).alias("r_s"))


@query("est_from_resemblance", "SELECT x, y, round(r * (fx + fy) / (1 + r), 6) AS a_hat FROM fixed_r JOIN fixed_pairs USING (x, y)", _RS)
def est_from_resemblance(spark, d):
    return _equal_sizes(spark, d).select("x", "y", r6(estimate.est_from_resemblance(F.col("r_s"))).alias("a_hat"))


@query("est_postings_sample", "SELECT x, y, round(found::DOUBLE * fx * fy / (sx * sy), 6) AS a_hat FROM drawn_pairs")
def est_postings_sample(spark, d):
    return _drawn(Setup(spark, d)).select("x", "y", r6(estimate.est_from_postings(F.col("found"), F.col("sx"), F.col("sy"))).alias("a_hat"))


@query("est_doc_sample", f"SELECT x, y, round({S.MF}, 6) AS mf, round({S.approx()}, 6) AS mle_approx FROM doc_pairs_st")
def est_doc_sample(spark, d):
    return _doc_tables(Setup(spark, d)).select("x", "y", r6(estimate.est_margin_free()).alias("mf"), r6(estimate.est_mle_approx()).alias("mle_approx"))


@query("estimated_tables", f"SELECT x, y, round(v, 6) AS a, round(fx - v, 6) AS b, round(fy - v, 6) AS c, round(D - fx - fy + v, 6) AS d_none FROM (SELECT *, {S.approx()} AS v FROM pairs_st)")
def estimated_tables(spark, d):
    rows = Setup(spark, d).samples.withColumn("v", estimate.est_mle_approx())
    return tables.complete_table(rows, "v").select("x", "y", *(r6(F.col(c)).alias(c) for c in ("a", "b", "c", "d_none")))


_ALL = f"SELECT x, y, 'ind' AS method, round({S.IND}, 6) AS a_hat FROM pairs_st UNION ALL SELECT x, y, 'mf', round({S.MF}, 6) FROM pairs_st UNION ALL SELECT x, y, 'mle', round(a_hat, 6) FROM roots UNION ALL SELECT x, y, 'mle_approx', round({S.approx()}, 6) FROM pairs_st UNION ALL SELECT x, y, 'mle_approx_s', round({S.approx(1)}, 6) FROM pairs_st"


@query("estimate_all_methods", f"SELECT x, y, method, a_hat, 'ok' AS status FROM ({_ALL})", S.MLE)
def estimate_all_methods(spark, d):
    rows = estimate.estimate(Setup(spark, d).samples, ["ind", "mf", "mle", "mle_approx", "mle_approx_s"])
    return rows.select("x", "y", "method", r6(F.col("a_hat")).alias("a_hat"), "status")


@query("estimates_unpivot", f"SELECT x, y, method, a_hat FROM ({_ALL})", S.MLE)
def estimates_unpivot(spark, d):
    wide = estimate.estimate(Setup(spark, d).samples, ["ind", "mf", "mle", "mle_approx", "mle_approx_s"], "wide")
    return wide.unpivot(["x", "y"], ["ind", "mf", "mle", "mle_approx", "mle_approx_s"], "method", "a_hat").select("x", "y", "method", r6(F.col("a_hat")).alias("a_hat"))


@query("estimates_clamped", f"SELECT x, y, round(greatest(greatest(s11, s00 - (D - fx - fy)), least(least(fx - s10, fy - s01), {S.MF})), 6) AS a_hat FROM pairs_st")
def estimates_clamped(spark, d):
    return Setup(spark, d).samples.select("x", "y", r6(estimate.clamped(estimate.est_margin_free())).alias("a_hat"))


# association measures

_LLR = "2 * (" + " + ".join(f"CASE WHEN {o} > 0 THEN {o} * ln({o} * D::DOUBLE / ({e})) ELSE 0 END" for o, e in (("a", "fx::DOUBLE * fy"), ("(fx - a)", "fx::DOUBLE * (D - fy)"), ("(fy - a)", "fy::DOUBLE * (D - fx)"), ("(D - fx - fy + a)", "(D - fx)::DOUBLE * (D - fy)"))) + ")"
_COS = "a / sqrt(fx::DOUBLE * fy)"
_RES = "a::DOUBLE / (fx + fy - a)"
_PMI = "CASE WHEN a > 0 THEN ln(a * D::DOUBLE / (fx::DOUBLE * fy)) END"


def _measure(name: str, expression: str, column: str):
    @query(name, f"SELECT x, y, round({expression}, 6) AS score FROM exact")
    def run(spark, d):
        return Setup(spark, d).exact.select("x", "y", r6(measures.measures(F.col("a"))[column]).alias("score"))

    return run


_measure("assoc_cosine", _COS, "cosine")
_measure("assoc_resemblance", _RES, "resemblance")
_measure("assoc_llr", _LLR, "llr")
_measure("assoc_pmi", _PMI, "pmi")


@query("assoc_more", """SELECT x, y, round(D::DOUBLE * power(a * D::DOUBLE - fx::DOUBLE * fy, 2) / (fx::DOUBLE * fy * (D - fx) * (D - fy)), 6) AS chi2,
    round(CASE WHEN (fx - a) * (fy - a) > 0 THEN a * (D - fx - fy + a) / ((fx - a)::DOUBLE * (fy - a)) END, 6) AS odds_ratio, round(2.0::DOUBLE * a / (fx + fy), 6) AS dice,
    round(a * D::DOUBLE / (fx::DOUBLE * fy), 6) AS lift, round(a::DOUBLE / fx, 6) AS confidence FROM exact WHERE fx < D AND fy < D""")
def assoc_more(spark, d):
    found = measures.measures(F.col("a"))
    return Setup(spark, d).exact.where("fx < D and fy < D").select("x", "y", *(r6(found[n]).alias(n) for n in ("chi2", "odds_ratio", "dice", "lift", "confidence")))


@query("assoc_from_sketch", f"SELECT x, y, round(a, 6) AS a_hat, round({_COS}, 6) AS cosine, round({_RES}, 6) AS resemblance, round({_LLR}, 5) AS llr FROM (SELECT *, {S.approx()} AS a FROM pairs_st)")
def assoc_from_sketch(spark, d):
    rows = measures.associate(Setup(spark, d).samples)
    return rows.select("x", "y", r6(F.col("a_hat")).alias("a_hat"), r6(F.col("cosine")).alias("cosine"), r6(F.col("resemblance")).alias("resemblance"), F.round("llr", 5).alias("llr"))
