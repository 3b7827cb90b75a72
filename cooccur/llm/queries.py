"""The queries opN_<name> and, where SQL can express one, its DuckDB counterpart."""

from __future__ import annotations

from cooccur import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.llm import bpe, cws, grace, langid, lm, mixing, pii, simhash, toxicity, warc
from cooccur.llm.common import documents, remainder


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.summary(documents(spark, sf_dir))


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(documents(spark, sf_dir))


def op3_attention_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def op4_weighted_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cws.edited_fingerprints(documents(spark, sf_dir))


def op5_simhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(documents(spark, sf_dir))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.train(docs, labels.where(remainder(F.col("doc_id"), 5) != 0))
    return toxicity.score(docs, model).select("doc_id", (remainder(F.col("doc_id"), 5) == 0).alias("held_out"), "score", "predicted")


def op8_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.derivatives(spark.read.parquet(f"{sf_dir}/pages.parquet")).drop("date", "http_headers")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = langid.train(langid.learned_from(docs))
    return langid.identify(docs, model).select("doc_id", (remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score", "cosine", "rejected")


def op10_exact_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grace.exact_duplicates(documents(spark, sf_dir))


QUERIES = {
    "op1_personal_data": op1_personal_data,
    "op2_mix_sources": op2_mix_sources,
    "op3_attention_scores": op3_attention_scores,
    "op4_weighted_fingerprints": op4_weighted_fingerprints,
    "op5_simhash_components": op5_simhash_components,
    "op6_byte_bpe": op6_byte_bpe,
    "op7_toxicity": op7_toxicity,
    "op8_warc_derivatives": op8_warc_derivatives,
    "op9_language_id": op9_language_id,
    "op10_exact_duplicates": op10_exact_duplicates,
}



def _sql_replace(x: str, pattern: str, by: str) -> str:
    return f"regexp_replace({x}, '{pattern}', {by}, 'g')"


def _sql_decoded(x: str) -> str:
    quoted = lambda t: "'" + t.replace("'", "''") + "'"
    known = "MAP {" + ", ".join(f"{quoted(k)}: {quoted(v)}" for k, v in warc.NAMED.items()) + "}"
    code = "CASE WHEN r[1:1] = '#' AND lower(r[2:2]) = 'x' THEN ('0x' || r[3:])::BIGINT WHEN r[1:1] = '#' THEN r[2:]::BIGINT END"
    char = f"CASE WHEN r = '' THEN NULL WHEN r[1:1] <> '#' THEN {known}[r] WHEN ({code}) BETWEEN 1 AND 55295 OR ({code}) BETWEEN 57344 AND 1114111 THEN chr(({code})::INTEGER) END"
    found = f"(SELECT CASE WHEN c IS NULL THEN '&' || q ELSE c || q[length(r) + 2:] END FROM (SELECT q, r, {char} AS c FROM (SELECT p AS q, regexp_extract(p, '{warc.REFERENCE}', 1) AS r)))"
    return f"(SELECT s[1] || coalesce((SELECT string_agg({found}, '' ORDER BY k) FROM (SELECT unnest(s[2:]) AS p, generate_subscripts(s[2:], 1) AS k)), '') FROM (SELECT string_split({x}, '&') AS s))"


def _sql_text(x: str) -> str:
    x = _sql_replace(_sql_replace(x, warc.UNSEEN, "' '"), r"[ \t\r\n\f]+", "' '")
    x = _sql_decoded(_sql_replace(_sql_replace(x, rf"(?i)</?(?:{warc.BREAKS})\b[^>]*>", "chr(10)"), "<[^>]*>?", "''"))
    return _sql_replace(_sql_replace(_sql_replace(x, r"[ \t]+", "' '"), r" ?\n[ \n]*", "chr(10)"), r"^[ \n]+|[ \n]+$", "''")


def _sql_urn(x: str) -> str:
    return f"(SELECT '<urn:uuid:' || h[1:8] || '-' || h[9:12] || '-' || h[13:16] || '-' || h[17:20] || '-' || h[21:32] || '>' FROM (SELECT md5({x}) AS h))"


_END = "chr(13) || chr(10)"
_WARC = rf"""
    WITH raw AS (SELECT page_id, coalesce(url, '') AS target_uri, coalesce(html, '') AS payload FROM pages),
    hashed AS (SELECT *, 'sha256:' || sha256(payload) AS payload_digest FROM raw),
    named AS (SELECT *, {_sql_urn("'response|' || page_id || '|' || target_uri || '|' || payload_digest")} AS response_id FROM hashed),
    blocks AS (
        SELECT *, 'response' AS record_type, response_id AS record_id, NULL AS refers_to, 'text/html' AS content_type, payload AS block FROM named
        UNION ALL
        SELECT *, 'metadata', {_sql_urn("'metadata|' || response_id")}, response_id, 'application/warc-fields',
            'title: ' || trim({_sql_decoded(_sql_replace("regexp_extract(payload, '(?is)<title[^>]*>(.*?)</title', 1)", r"[ \t\r\n\f]+", "' '"))}) || {_END}
            || 'language: ' || regexp_extract(payload, '(?i)<html[^>]*\blang="([^"]*)"', 1) || {_END} || 'outlinks: ' || len(regexp_extract_all(payload, '(?i)<a\s[^>]*href=')) || {_END}
            || 'source-content-type: text/html' || {_END} || 'source-digest: ' || payload_digest || {_END} || 'source-uri: ' || target_uri || {_END} FROM named
        UNION ALL
        SELECT *, 'conversion', {_sql_urn("'conversion|' || response_id")}, response_id, 'text/plain', {_sql_text("payload")} FROM named)
    SELECT page_id, record_type, record_id, refers_to, target_uri, content_type, strlen(block)::BIGINT AS content_length, 'sha256:' || sha256(block) AS block_digest, payload_digest, block FROM blocks"""

ORACLE_SQL = {
    "op2_mix_sources": f"""
        WITH sized AS (
            SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size FROM documents),
        ranked AS (
            SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rn FROM sized GROUP BY source),
        weighed AS (SELECT *, [5, 2, 1][(rn - 1) % 3 + 1] AS weight FROM ranked),
        rated AS (SELECT *, 2 * source_size / weight AS ratio FROM weighed),
        levels AS (
            SELECT *, ((SELECT sum(source_size) FROM rated) * 1.5::DOUBLE - coalesce(sum(2 * source_size) OVER b, 0)) / ((SELECT sum(weight) FROM rated) - coalesce(sum(weight) OVER b, 0)) AS level
            FROM rated WINDOW b AS (ORDER BY ratio, rn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
        targets AS (
            SELECT source, rn, source_size, least(2.0::DOUBLE * source_size, coalesce((SELECT max(level) FROM levels WHERE level < ratio) * weight, 2.0::DOUBLE * source_size)) AS target FROM levels),
        quotas AS (
            SELECT *, floor(target + 0.5)::BIGINT // greatest(source_size, 1) AS passes, floor(target + 0.5)::BIGINT % greatest(source_size, 1) AS rest,
                source_size // {mixing.BLOCK} AS blocks FROM targets),
        doc_rows AS (
            SELECT s.doc_id, s.size, q.*, sum(s.size) OVER (PARTITION BY q.rn ORDER BY md5(coalesce(s.doc_id::VARCHAR, '')), s.doc_id, s.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT - s.size AS off
            FROM sized s JOIN quotas q ON s.source IS NOT DISTINCT FROM q.source),
        ranks AS (SELECT rn, passes, rest, blocks AS full_blocks, u.j AS j FROM quotas, unnest(range(blocks)) AS u(j)),
        permuted AS (
            WITH RECURSIVE walk AS (
                SELECT rn, passes, rest, full_blocks, j, j AS x, 0::BIGINT AS r FROM ranks
                UNION ALL
                SELECT rn, passes, rest, full_blocks, j, CASE WHEN (((w * w + top) % {mixing.MODULUS}) >> 16) % 2 = 1 THEN mirror ELSE x END, r + 1
                FROM (
                    SELECT *, ((top % {mixing.MODULUS}) * {mixing.FACTOR} + k) % {mixing.MODULUS} AS w
                    FROM (
                        SELECT *, greatest(x, mirror) AS top
                        FROM (
                            SELECT *, (((k * {mixing.FACTOR}) % {mixing.MODULUS} - x) % full_blocks + full_blocks) % full_blocks AS mirror
                            FROM (
                                SELECT *, ((rn * 104729 + passes * 1299709 + {mixing.SEED} + r * 7919) * {mixing.FACTOR}) % {mixing.MODULUS} AS k
                                FROM walk WHERE r < {mixing.ROUNDS})))))
            SELECT rn, x AS block, least({mixing.BLOCK}, greatest(0, rest - j * {mixing.BLOCK})) AS take FROM walk WHERE r = {mixing.ROUNDS}),
        cuts AS (
            SELECT rn, block, take FROM permuted
            UNION ALL
            SELECT rn, blocks, greatest(0, rest - blocks * {mixing.BLOCK}) FROM quotas),
        pieces AS (
            SELECT rn, off, size, u.block AS block FROM doc_rows, unnest(range(off // {mixing.BLOCK}, (off + greatest(size, 1) - 1) // {mixing.BLOCK} + 1)) AS u(block) WHERE size > 0),
        partly AS (
            SELECT rn, off, sum(greatest(0, least(off + size, block * {mixing.BLOCK} + take) - greatest(off, block * {mixing.BLOCK})))::BIGINT AS n
            FROM pieces JOIN cuts USING (rn, block) GROUP BY rn, off)
        SELECT d.doc_id, d.size, d.source_size, d.target, (d.passes * d.size + CASE WHEN d.size > 0 THEN coalesce(p.n, 0) ELSE 0 END)::BIGINT AS taken
        FROM doc_rows d LEFT JOIN partly p ON d.rn = p.rn AND d.off = p.off""",
    "op8_warc_derivatives": _WARC,
    "op10_exact_duplicates": r"""
        WITH rows AS (
            SELECT doc_id, length(coalesce(text, '')) AS n, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS body
            FROM documents),
        ranked AS (
            SELECT doc_id, body, first_value(doc_id) OVER (PARTITION BY body ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY body) AS group_size
            FROM rows)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(body) AS text_sha256 FROM ranked""",
}
