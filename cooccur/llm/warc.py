"""Derivatives of web archive responses (operator 8): linked metadata and plain-text conversion records.

Every response gets a record of its own and two derivatives that name it in
WARC-Refers-To and carry its target, date and payload digest: metadata (title,
language, links, source headers) and a plain-text conversion. Identifiers are
made of what they identify, so a task that runs twice writes the same records.
All of it is one projection over the pages: no shuffle, no Python.

In the frame, `block` is a response's payload and `http_headers` its header
block, if it came with one. Files hold both: a response record's block is the
header block and the payload, with a digest of its own, and a payload without
headers is a resource record.

Defined cases: a null page is an empty payload, a null address an empty one; a
payload that starts with an HTTP status line loses its header block, which
becomes the source headers; unclosed tags at the end of a page are dropped with
the text after them; character references are decoded once, unknown ones and
those without a semicolon stay as they are; repeated rows give the same records
again; an empty table gives none; other columns are ignored, but for `date`,
which is kept if there is one.
"""

from __future__ import annotations

from html.entities import name2codepoint

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Elements whose contents are no text, and tags that end a line (fixed values).
HIDDEN = ("script", "style", "noscript", "template")
BREAKS = "p|div|br|li|ul|ol|nav|article|section|header|footer|aside|main|table|tr|td|th|h1|h2|h3|h4|h5|h6|title|head|body|html|blockquote|pre|form|hr"
#: Contents that are no text, with comments, in one pattern.
UNSEEN = "(?is)" + "|".join([*(rf"<{name}\b.*?</{name}\s*>" for name in HIDDEN), "<!--.*?-->"])
#: Named character references of the standard library's table; a blank that doesn't break is a blank.
NAMED = {name: chr(code) for name, code in name2codepoint.items()} | {"apos": "'", "nbsp": " "}
REFERENCE = "^(#[0-9]{1,7}|#[xX][0-9A-Fa-f]{1,6}|[A-Za-z][A-Za-z0-9]{1,31});"
CRLF = "\r\n"
VERSION = "WARC/1.1"


def _character(name: Column, known: Column) -> Column:
    """The character that a reference names, null if there is none. known: map of the named ones."""
    code = F.when(name.rlike("^#[0-9]"), F.substring(name, F.lit(2), F.length(name)).cast("int")).when(name.rlike("^#[xX]"), F.conv(F.substring(name, F.lit(3), F.length(name)), 16, 10).cast("int"))
    valid = code.between(1, 0xD7FF) | code.between(0xE000, 0x10FFFF)
    return F.when(valid, F.decode(F.unhex(F.lpad(F.hex(code), 8, "0")), "UTF-32")).when(~F.startswith(name, F.lit("#")), F.try_element_at(known, name))


def decoded(text: Column) -> Column:
    """The text with its character references decoded; whatever makes the text is worked out once, as it is bound to a name."""
    return F.element_at(F.transform(F.array(text), _decoded), 1)


def _decoded(text: Column) -> Column:
    """The text with its character references decoded, each once. Names and characters are found one after the other, so that neither is worked out twice."""
    known = F.create_map(*(F.lit(x) for pair in NAMED.items() for x in pair))
    parts = F.split(text, "&")
    named = F.transform(F.slice(parts, 2, F.size(parts)), lambda p: F.struct(p.alias("part"), F.regexp_extract(p, REFERENCE, 1).alias("name")))
    found = F.transform(named, lambda p: F.struct(p["part"].alias("part"), p["name"].alias("name"), F.when(p["name"] != "", _character(p["name"], known)).alias("char")))
    rest = F.transform(found, lambda p: F.coalesce(F.concat(p["char"], F.substring(p["part"], F.length(p["name"]) + 2, F.length(p["part"]))), F.concat(F.lit("&"), p["part"])))
    return F.concat(F.element_at(parts, 1), F.array_join(rest, ""))


def plain_text(html: Column) -> Column:
    """Visible text, a line for each block."""
    html = F.regexp_replace(F.regexp_replace(html, UNSEEN, " "), r"[ \t\r\n\f]+", " ")
    html = F.regexp_replace(html, rf"(?i)</?(?:{BREAKS})\b[^>]*>", "\n")
    text = decoded(F.regexp_replace(html, r"<[^>]*>?", ""))
    text = F.regexp_replace(F.regexp_replace(text, r"[ \t]+", " "), r" ?\n[ \n]*", "\n")
    return F.regexp_replace(text, r"^[ \n]+|[ \n]+$", "")


def digest(text: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(text.cast("binary"), 256))


def urn(*parts: Column) -> Column:
    """An identifier in the form of a UUID, made of the hash of its parts."""
    h = F.md5(F.concat_ws("|", *parts).cast("binary"))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *(F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12)))), F.lit(">"))


def responses(pages: DataFrame) -> DataFrame:
    """page_id, target_uri, date, source_headers, payload, payload_digest, response_id."""
    raw = F.coalesce(pages["html"].cast("string"), F.lit(""))
    date = pages["date"].cast("string") if "date" in pages.columns else F.lit(None).cast("string")
    rows = pages.select(pages["page_id"].cast("long").alias("page_id"), F.coalesce(pages["url"].cast("string"), F.lit("")).alias("target_uri"), date.alias("date"), raw.alias("raw"))
    head = F.when(F.startswith("raw", F.lit("HTTP/")) & F.contains("raw", F.lit(CRLF * 2)), F.substring_index("raw", CRLF * 2, 1))
    rows = rows.withColumn("source_headers", head)
    body = F.when(F.col("source_headers").isNull(), F.col("raw")).otherwise(F.substring(F.col("raw"), F.length("source_headers") + 5, F.length("raw")))
    rows = rows.withColumn("payload", body).withColumn("payload_digest", digest(F.col("payload"))).drop("raw")
    return rows.withColumn("response_id", urn(F.lit("response"), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.col("target_uri"), F.col("payload_digest")))


def source_type(headers: Column) -> Column:
    """Content type of the source headers, text/html without them."""
    named = F.regexp_extract(headers, r"(?im)^content-type:[ \t]*([^\r\n]*)", 1)
    return F.when(headers.isNull() | (named == ""), F.lit("text/html")).otherwise(named)


def header_fields(headers: Column) -> Column:
    """Status line and source headers as fields, one a line in order, folded lines joined; null without them."""
    listed = F.split(F.regexp_replace(headers, r"\r\n[ \t]+", " "), CRLF)
    named = F.transform(F.slice(listed, 2, F.size(listed)), lambda h: F.concat(F.lit("source-header-"), h))
    return F.concat_ws(CRLF, F.concat(F.lit("source-status: "), F.element_at(listed, 1)), named)


def derivatives(pages: DataFrame) -> DataFrame:
    """page_id, record_type, record_id, refers_to, target_uri, date, content_type, content_length, block_digest, payload_digest (of the response), http_headers, block."""
    rows = responses(pages).withColumn("text", plain_text(F.col("payload")))
    title = F.trim(decoded(F.regexp_replace(F.regexp_extract("payload", r"(?is)<title[^>]*>(.*?)</title", 1), r"[ \t\r\n\f]+", " ")))
    lang = F.regexp_extract("payload", r"(?i)<html[^>]*\blang=\"([^\"]*)\"", 1)
    links = F.regexp_count("payload", F.lit(r"(?i)<a\s[^>]*href=")).cast("string")
    lines = [
        F.concat(F.lit("title: "), title), F.concat(F.lit("language: "), lang), F.concat(F.lit("outlinks: "), links), F.concat(F.lit("source-content-type: "), source_type(F.col("source_headers"))),
        F.concat(F.lit("source-digest: "), F.col("payload_digest")), F.concat(F.lit("source-uri: "), F.col("target_uri")),
        F.when(F.col("source_headers").isNotNull(), header_fields(F.col("source_headers"))),
    ]
    rows = rows.withColumn("fields", F.concat(F.concat_ws(CRLF, *lines), F.lit(CRLF)))

    def record(kind: str, content_type: Column, block: Column, refers: Column) -> Column:
        return F.struct(F.lit(kind).alias("record_type"), content_type.alias("content_type"), block.alias("block"), refers.alias("refers_to"))

    none = F.lit(None).cast("string")
    kinds = F.array(
        record("response", source_type(F.col("source_headers")), F.col("payload"), none),
        record("metadata", F.lit("application/warc-fields"), F.col("fields"), F.col("response_id")),
        record("conversion", F.lit("text/plain"), F.col("text"), F.col("response_id")),
    )
    out = rows.select("page_id", "target_uri", "date", "payload_digest", "response_id", "source_headers", F.inline(kinds))
    own = urn(F.col("record_type"), F.col("response_id"))
    return out.select(
        "page_id", "record_type", F.when(F.col("record_type") == "response", F.col("response_id")).otherwise(own).alias("record_id"), "refers_to", "target_uri", "date", "content_type",
        F.octet_length("block").cast("long").alias("content_length"), F.when(F.col("record_type") == "response", F.col("payload_digest")).otherwise(digest(F.col("block"))).alias("block_digest"), "payload_digest",
        F.when(F.col("record_type") == "response", F.col("source_headers")).alias("http_headers"), "block",
    )


def serialised(records: DataFrame) -> DataFrame:
    """record: headers and block of each record, as a WARC file has them."""
    def line(name: str, value: Column) -> Column:
        return F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))  # null without a value, which concat_ws leaves out

    own, with_headers = F.col("record_type") == "response", F.col("http_headers").isNotNull()
    rows = records.withColumn("_body", F.when(with_headers, F.concat("http_headers", F.lit(CRLF * 2), "block")).otherwise(F.col("block")))
    head = F.concat_ws(
        "", F.lit(VERSION + CRLF), line("WARC-Type", F.when(own & ~with_headers, F.lit("resource")).otherwise(F.col("record_type"))), line("WARC-Record-ID", F.col("record_id")), line("WARC-Refers-To", F.col("refers_to")),
        line("WARC-Target-URI", F.col("target_uri")), line("WARC-Date", F.col("date")), line("WARC-Block-Digest", F.when(with_headers, digest(F.col("_body"))).otherwise(F.col("block_digest"))),
        line("WARC-Payload-Digest", F.when(own, F.col("payload_digest"))), line("WARC-Source-Payload-Digest", F.when(~own, F.col("payload_digest"))),
        line("Content-Type", F.when(with_headers, F.lit("application/http; msgtype=response")).otherwise(F.col("content_type"))), line("Content-Length", F.octet_length("_body").cast("string")),
    )
    return rows.select(F.concat(head, F.lit(CRLF), F.col("_body")).alias("record"))


def write_warc(records: DataFrame, path: str) -> None:
    """Gzipped WARC files in a folder; two line ends close each record."""
    serialised(records).write.mode("overwrite").option("lineSep", CRLF * 2).option("compression", "gzip").text(path)
