"""Archive records: character references, whole responses in files, odd pages."""

import gzip
import hashlib

import pytest

warc = pytest.importorskip("cooccur.llm.warc")

PAGES = "page_id long, url string, html string"


def test_character_references(spark):
    cases = {"&#8217;": "’", "&eacute;": "é", "&#x1F600;": "😀", "&amp;lt;": "&lt;", "&bogus;": "&bogus;", "a & b": "a & b", "&#0;": "&#0;", "&#xD800;": "&#xD800;", "&#9999999;": "&#9999999;", "&nbsp;x": " x", "&copy": "&copy", "&apos;": "'"}
    rows = spark.createDataFrame([(k, "", v) for k, v in enumerate(cases)], PAGES)
    found = {r.page_id: r.t for r in rows.select("page_id", warc.decoded(rows["html"]).alias("t")).collect()}
    assert list(found[k] for k in range(len(cases))) == list(cases.values())


def test_files_hold_whole_responses(spark, tmp_path):
    page = "HTTP/1.1 200 OK\r\nServer: x/1\r\n\r\n<p>Hi</p>"
    pages = spark.createDataFrame([(1, "http://a/", page), (2, "http://b/", "<p>Ho</p>")], PAGES)
    records = {(r.record.split("\r\n")[1], "Target-URI: http://a" in r.record): r.record for r in warc.serialised(warc.derivatives(pages)).collect()}
    response = records["WARC-Type: response", True]
    assert response.endswith(f"Content-Length: {len(page)}\r\n\r\n{page}") and f"WARC-Block-Digest: sha256:{hashlib.sha256(page.encode()).hexdigest()}" in response
    assert f"WARC-Payload-Digest: sha256:{hashlib.sha256(b'<p>Hi</p>').hexdigest()}" in response and "msgtype=response" in response
    assert "WARC-Type: resource" in records["WARC-Type: resource", False]
    assert "WARC-Payload-Digest" not in records["WARC-Type: conversion", True] and "WARC-Source-Payload-Digest" in records["WARC-Type: conversion", True]
    warc.write_warc(warc.derivatives(pages), f"{tmp_path}/out")
    files = [gzip.open(f).read() for f in (tmp_path / "out").glob("*.gz")]
    assert sum(f.count(b"WARC/1.1\r\n") for f in files) == 6 and all(f.endswith(b"\r\n\r\n") for f in files if f)


def test_odd_pages(spark):
    long = "<p>x</p>" * 20_000 + "<script>never closed"
    rows = spark.createDataFrame([(1, "u", long, "2020"), (1, "u", long, "2020"), (None, None, None, None), (2, "", "", "x")], PAGES + ", date string")
    out = warc.derivatives(rows).collect()
    assert len(out) == 12 and len({r.record_id for r in out}) == 9 and {r.date for r in out} == {"2020", None, "x"}
    text = next(r.block for r in out if r.record_type == "conversion" and r.page_id == 1)
    assert text.startswith("x\nx") and "<" not in text
    assert warc.derivatives(rows.limit(0)).count() == 0
