"""DuckDB counterparts, written from the definitions: documents are enumerated, likelihoods are compared integer by integer."""

from __future__ import annotations

import re

from cooccur.sources.fixtures import FOUR_DOCUMENTS, FOUR_JOINTS, FOUR_MARGINS, HITS, PAIR_HITS, WORKED_DOCUMENTS, WORKED_SIZE, WORKED_X, WORKED_Y

SEED, TOP, RATE, FLOOR = 7, 60, 0.1, 20
SEEDS, RATES = [7, 11, 13], [0.02, 0.1, 0.3]
LETTERS = r"\p{L}+"


def _values(rows, names: str) -> str:
    body = ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else f"{v}::{'DOUBLE' if isinstance(v, float) else 'BIGINT'}" for v in r) + ")" for r in rows)
    return f"SELECT * FROM (VALUES {body}) AS t({names})"


def _cells(pairs: str, post: str, keys: str = "") -> dict[str, str]:
    """CTEs nx, ny, nxy counted over documents up to n, and the sample table of each pair."""
    k = f"{keys}, " if keys else ""
    using = f"({keys}, x, y)" if keys else "(x, y)"
    on = "".join(f" AND q.{c.strip()} = p.{c.strip()}" for c in keys.split(",") if c.strip() == "rep")
    on2 = "".join(f" AND r.{c.strip()} = p.{c.strip()}" for c in keys.split(",") if c.strip() == "rep")
    pk = "".join(f"p.{c.strip()}, " for c in keys.split(",") if c.strip())
    return {
        f"{pairs}_nx": f"SELECT {pk}p.x, p.y, count(*) AS nx FROM {pairs} p JOIN {post} q ON q.term = p.x AND q.rid <= p.n{on} GROUP BY ALL",
        f"{pairs}_ny": f"SELECT {pk}p.x, p.y, count(*) AS ny FROM {pairs} p JOIN {post} q ON q.term = p.y AND q.rid <= p.n{on} GROUP BY ALL",
        f"{pairs}_nxy": f"SELECT {pk}p.x, p.y, count(*) AS s11 FROM {pairs} p JOIN {post} q ON q.term = p.x AND q.rid <= p.n{on} JOIN {post} r ON r.term = p.y AND r.rid = q.rid{on2} GROUP BY ALL",
        f"{pairs}_st": f"""SELECT {k}x, y, fx, fy, D, n, coalesce(nx, 0)::BIGINT AS nx, coalesce(ny, 0)::BIGINT AS ny, coalesce(s11, 0)::BIGINT AS s11,
            (coalesce(nx, 0) - coalesce(s11, 0))::BIGINT AS s10, (coalesce(ny, 0) - coalesce(s11, 0))::BIGINT AS s01, (n - coalesce(nx, 0) - coalesce(ny, 0) + coalesce(s11, 0))::BIGINT AS s00
            FROM {pairs} LEFT JOIN {pairs}_nx USING {using} LEFT JOIN {pairs}_ny USING {using} LEFT JOIN {pairs}_nxy USING {using} CROSS JOIN big""",
    }


_RANKED = "SELECT term, f, s, rid FROM (SELECT p.term, f, s, rid, row_number() OVER (PARTITION BY p.term ORDER BY rid) AS rn FROM post p JOIN {sized} z ON z.term = p.term) WHERE rn <= s"
_PAIRS = "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, a.s AS sx, b.s AS sy, a.kmax AS kx, b.kmax AS ky, least(a.kmax, b.kmax) AS n FROM {sk} a JOIN {sk} b ON a.term < b.term"
_SK = "SELECT term, f, s, max(rid)::BIGINT AS kmax, string_agg(rid::VARCHAR, ',' ORDER BY rid) AS ids, list(rid ORDER BY rid) AS list FROM {e} GROUP BY term, f, s"

CTES: dict[str, str] = {
    "docs_all": "SELECT doc_id, text FROM documents",
    "inc_all": f"SELECT DISTINCT doc_id, w AS term FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{LETTERS}')) AS w FROM docs_all)",
    "corpus": "SELECT doc_id, text FROM documents WHERE lang = 'en'",
    "inc": f"SELECT DISTINCT doc_id, w AS term FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{LETTERS}')) AS w FROM corpus) WHERE length(w) >= 2",
    "big": "SELECT count(*)::BIGINT AS D FROM corpus",
    "margins": "SELECT term, count(*)::BIGINT AS f FROM inc GROUP BY term",
    "vocab": f"SELECT term, f FROM margins ORDER BY f DESC, term LIMIT {TOP}",
    "ids": f"SELECT doc_id, row_number() OVER (ORDER BY md5('{SEED}:' || doc_id), doc_id) AS rid FROM corpus",
    "post": "SELECT inc.term, ids.rid FROM inc JOIN vocab ON vocab.term = inc.term JOIN ids ON ids.doc_id = inc.doc_id",
    "sized": f"SELECT term, f, least(f, greatest({FLOOR}, ceil({RATE}::DOUBLE * f)))::BIGINT AS s FROM vocab",
    "entries": _RANKED.format(sized="sized"),
    "sk": _SK.format(e="entries"),
    "pairs": _PAIRS.format(sk="sk"),
    **_cells("pairs", "post"),
    "fixed_sized": "SELECT term, f, least(f, 25)::BIGINT AS s FROM vocab",
    "fixed_entries": _RANKED.format(sized="fixed_sized"),
    "fixed_sk": _SK.format(e="fixed_entries"),
    "fixed_pairs": _PAIRS.format(sk="fixed_sk"),
    "word_sized": "SELECT term, f, least(f, 5 + 3 * length(term))::BIGINT AS s FROM vocab",
    "word_entries": _RANKED.format(sized="word_sized"),
    "word_sk": _SK.format(e="word_entries"),
    "full_sized": "SELECT term, f, f AS s FROM vocab",
    "full_entries": _RANKED.format(sized="full_sized"),
    "full_sk": _SK.format(e="full_entries"),
    "full_pairs": _PAIRS.format(sk="full_sk"),
    **_cells("full_pairs", "post"),
    "exact": """SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, D,
        (SELECT count(*) FROM post p JOIN post q ON p.rid = q.rid WHERE p.term = a.term AND q.term = b.term)::BIGINT AS a FROM vocab a JOIN vocab b ON a.term < b.term CROSS JOIN big""",
    "reach_pairs": "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, least(CASE WHEN a.s = a.f THEN D ELSE a.kmax END, CASE WHEN b.s = b.f THEN D ELSE b.kmax END) AS n FROM sk a JOIN sk b ON a.term < b.term CROSS JOIN big",
    **_cells("reach_pairs", "post"),
    "doc_pairs": "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, 100::BIGINT AS n FROM vocab a JOIN vocab b ON a.term < b.term",
    **_cells("doc_pairs", "post"),
    "drawn": f"SELECT term, rid, f, s FROM (SELECT p.term, rid, f, s, row_number() OVER (PARTITION BY p.term ORDER BY md5('{SEED}:' || p.term || ':' || rid), rid) AS rn FROM post p JOIN sized z ON z.term = p.term) WHERE rn <= s",
    "drawn_pairs": "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, a.s AS sx, b.s AS sy, (SELECT count(*) FROM drawn p JOIN drawn q ON p.rid = q.rid WHERE p.term = a.term AND q.term = b.term)::BIGINT AS found FROM sized a JOIN sized b ON a.term < b.term",
    # four words whose document frequencies are nearest to the published shares
    "targets": _values([(k, f / FOUR_DOCUMENTS) for k, f in enumerate(FOUR_MARGINS.values())], "k, share"),
    "four": "SELECT term, f FROM (SELECT k, term, f, row_number() OVER (PARTITION BY k ORDER BY abs(f / D::DOUBLE - share), term) AS rn FROM margins CROSS JOIN targets CROSS JOIN big) WHERE rn = 1",
    "reps": _values([(s,) for s in SEEDS], "rep"),
    "rates": _values([(r,) for r in RATES], "rate"),
    "rep_ids": "SELECT rep, doc_id, row_number() OVER (PARTITION BY rep ORDER BY md5(rep || ':' || doc_id), doc_id) AS rid FROM corpus CROSS JOIN reps",
    "four_exact": "SELECT a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, (SELECT count(*) FROM inc p JOIN inc q ON p.doc_id = q.doc_id WHERE p.term = a.term AND q.term = b.term)::BIGINT AS a FROM four a JOIN four b ON a.term < b.term",
    "rep_post": "SELECT rep, four.term, rid FROM inc JOIN four ON four.term = inc.term JOIN rep_ids ON rep_ids.doc_id = inc.doc_id",
    "rep_sized": "SELECT term, f, rate, least(f, greatest(1, ceil(rate * f)))::BIGINT AS s FROM four CROSS JOIN rates",
    "rep_sk": "SELECT rep, rate, term, f, s, max(rid)::BIGINT AS kmax FROM (SELECT p.rep, rate, p.term, f, s, rid, row_number() OVER (PARTITION BY p.rep, rate, p.term ORDER BY rid) AS rn FROM rep_post p JOIN rep_sized z ON z.term = p.term) WHERE rn <= s GROUP BY ALL",
    "rep_pairs": "SELECT a.rep, a.rate, a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, a.s AS sx, b.s AS sy, least(a.kmax, b.kmax) AS n FROM rep_sk a JOIN rep_sk b ON a.rep = b.rep AND a.rate = b.rate AND a.term < b.term",
    **_cells("rep_pairs", "rep_post", "rep, rate"),
    "many": f"SELECT term, f FROM margins ORDER BY f DESC, term LIMIT {TOP}",
    "many_exact": "SELECT x, y, fx, fy, a FROM exact",
    "many_post": "SELECT rep, many.term, rid FROM inc JOIN many ON many.term = inc.term JOIN rep_ids ON rep_ids.doc_id = inc.doc_id",
    "many_sized": f"SELECT term, f, rate, least(f, greatest({FLOOR}, ceil(rate * f)))::BIGINT AS s FROM many CROSS JOIN rates",
    "many_sk": "SELECT rep, rate, term, f, s, max(rid)::BIGINT AS kmax FROM (SELECT p.rep, rate, p.term, f, s, rid, row_number() OVER (PARTITION BY p.rep, rate, p.term ORDER BY rid) AS rn FROM many_post p JOIN many_sized z ON z.term = p.term) WHERE rn <= s GROUP BY ALL",
    "many_pairs": "SELECT a.rep, a.rate, a.term AS x, b.term AS y, a.f AS fx, b.f AS fy, least(a.kmax, b.kmax) AS n FROM many_sk a JOIN many_sk b ON a.rep = b.rep AND a.rate = b.rate AND a.term < b.term",
    **_cells("many_pairs", "many_post", "rep, rate"),
    "four_published": _values([(x, y, FOUR_MARGINS[x], FOUR_MARGINS[y], FOUR_DOCUMENTS, a) for (x, y), a in FOUR_JOINTS.items()], "x, y, fx, fy, D, a"),
    "hits": _values(list(HITS.items()), "term, f"),
    "pair_hits": _values([(*sorted(p), a) for p, a in PAIR_HITS.items()], "x, y, a"),
    "worked": _values([("x", i) for i in WORKED_X] + [("y", i) for i in WORKED_Y], "term, rid"),
    "worked_n": f"SELECT min(k) AS n FROM (SELECT term, max(rid) AS k FROM (SELECT term, rid, row_number() OVER (PARTITION BY term ORDER BY rid) AS rn FROM worked) WHERE rn <= {WORKED_SIZE} GROUP BY term)",
    "worked_st": f"""SELECT 'x' AS x, 'y' AS y, {len(WORKED_X)}::BIGINT AS fx, {len(WORKED_Y)}::BIGINT AS fy, {WORKED_DOCUMENTS}::BIGINT AS D, n, nx, ny, s11, nx - s11 AS s10, ny - s11 AS s01, n - nx - ny + s11 AS s00
        FROM (SELECT n, count(*) FILTER (hx AND NOT hy OR hx AND hy)::BIGINT AS nx, count(*) FILTER (hy)::BIGINT AS ny, count(*) FILTER (hx AND hy)::BIGINT AS s11
        FROM (SELECT n, u.i AS i, i IN (SELECT rid FROM worked WHERE term = 'x') AS hx, i IN (SELECT rid FROM worked WHERE term = 'y') AS hy FROM worked_n, unnest(range(1, n + 1)) AS u(i)) GROUP BY n)""",
}


def sql(final: str, extra: dict[str, str] | None = None) -> str:
    """A statement with the CTEs that it needs, in order. A CTE whose name starts with rec_ is recursive."""
    all_ctes = CTES | (extra or {})
    needed: set[str] = set()

    def visit(text: str) -> None:
        for name in all_ctes:
            if name not in needed and re.search(rf"\b{name}\b", text):
                needed.add(name)
                visit(all_ctes[name])

    visit(final)
    if not needed:
        return final
    return "WITH RECURSIVE " + ",\n".join(f"{n} AS ({all_ctes[n]})" for n in all_ctes if n in needed) + "\n" + final


IND = "fx::DOUBLE * fy / D"
MF = "D::DOUBLE / n * s11"


def approx(plus: int = 0) -> str:
    """The smaller root of the quadratic, as textbooks write it."""
    b, c, t = f"(s10 + {plus})", f"(s01 + {plus})", f"(2 * s11 + {2 * plus})"
    return f"""CASE WHEN {t} + {b} + {c} = 0 THEN NULL ELSE (fx * ({t} + {c}) + fy * ({t} + {b}))::DOUBLE / (2 * ({t} + {b} + {c}))
        - sqrt(power((fx * ({t} + {c}) - fy * ({t} + {b}))::DOUBLE, 2) + 4.0::DOUBLE * fx * fy * {b} * {c}) / (2 * ({t} + {b} + {c})) END"""


def binomial(top: str, k: str) -> str:
    return f"(lgamma({top} + 1.0) - lgamma({k} + 1.0) - lgamma({top} - {k} + 1.0))"


def argmax(st: str, keys: str = "x, y") -> dict[str, str]:
    """CTE best: the likeliest integer of each table by enumeration, the larger of two."""
    log = " + ".join((binomial("j", "s11"), binomial("(fx - j)", "s10"), binomial("(fy - j)", "s01"), binomial("(D - fx - fy + j)", "s00")))
    return {
        "trial": f"SELECT t.*, u.j AS j FROM {st} t, unnest(range(greatest(s11, s00 - (D - fx - fy)), least(fx - s10, fy - s01) + 1)) AS u(j)",
        "scored": f"SELECT {keys}, j, round({log}, 8) AS l FROM trial",
        "best": f"SELECT {keys}, max(j)::DOUBLE AS a_hat FROM (SELECT *, rank() OVER (PARTITION BY {keys} ORDER BY l DESC) AS r FROM scored) WHERE r = 1 GROUP BY {keys}",
    }


def bisected(st: str, up: str, lo: str, hi: str, keys: str = "x, y") -> dict[str, str]:
    """CTE roots: where the condition `up`, about a, stops holding."""
    cols = "fx, fy, D, n, s11, s10, s01, s00"
    return {
        "rec_root": f"""SELECT {keys}, {cols}, ({lo})::DOUBLE AS lo, ({hi})::DOUBLE AS hi, 0 AS k FROM {st}
            UNION ALL SELECT {keys}, {cols}, CASE WHEN {up} THEN a ELSE lo END, CASE WHEN {up} THEN hi ELSE a END, k + 1
            FROM (SELECT *, (lo + hi) / 2 AS a FROM rec_root WHERE k < 60)""",
        "roots": f"SELECT {keys}, {cols}, (lo + hi) / 2 AS a_hat FROM rec_root WHERE k = 60",
    }


FEASIBLE = ("greatest(s11, s00 - (D - fx - fy))", "least(fx - s10, fy - s01)")
RATIO_UP = "(fx - a + 1 - s10) / (fx - a + 1) * ((fy - a + 1 - s01) / (fy - a + 1)) * ((D - fx - fy + a) / (D - fx - fy + a - s00)) * (CASE WHEN s11 = 0 THEN 1 ELSE a / (a - s11) END) > 1"
MLE = bisected("pairs_st", RATIO_UP, *FEASIBLE)


def smoothed_up(plus: int) -> str:
    return f"(s11 + {plus}) / a - (s10 + {plus}) / (fx - a) - (s01 + {plus}) / (fy - a) + (s00 + {plus}) / (D - fx - fy + a) > 0"
