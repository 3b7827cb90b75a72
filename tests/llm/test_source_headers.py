"""What metadata records keep of their source."""

import pytest

warc = pytest.importorskip("cooccur.llm.warc")


def test_metadata_keeps_source_headers(spark):
    page = "HTTP/1.1 200 OK\r\nServer: x/1\r\nLast-Modified: Mon,\r\n 1 Jan\r\n\r\n<p>Hi</p>"
    rows = spark.createDataFrame([(1, "http://a/", page), (2, "http://b/", "<p>Hi</p>")], "page_id long, url string, html string")
    blocks = {r.page_id: r.block for r in warc.derivatives(rows).where("record_type = 'metadata'").collect()}
    assert blocks[1].endswith("source-uri: http://a/\r\nsource-status: HTTP/1.1 200 OK\r\nsource-header-Server: x/1\r\nsource-header-Last-Modified: Mon, 1 Jan\r\n")
    assert blocks[2].endswith("source-uri: http://b/\r\n")
