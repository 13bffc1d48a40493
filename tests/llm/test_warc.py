"""WARC derivatives: exact round trip, links, digests and odd inputs."""

import base64
import hashlib
import html
import html.parser
import random
import re
import time
import uuid

from mergewise.llm import queries, warc

PAGE = "<!DOCTYPE html><html><head><meta charset=\"utf-8\"><title>A &amp; B</title><style>p{}</style><script>var t='</p>';</script></head><body><!-- no --><p>One <b>two</b>&nbsp;three<br>four<p>a &lt; b</p><a href='/x?a=1&amp;b=2'>link</a></body></html>"


def test_round_trip_and_links(spark):
    rows = [(1, "http://h/é", PAGE), (2, None, None), (3, "http://h/\r\nX: y", ""), (4, "u", "plain < text & more"), (5, "u", "<p>" + "word " * 50000), (1, "http://h/é", PAGE)]
    df = spark.createDataFrame([(*r, "x", b"y") for r in rows], "page_id long, url string, html string, block string, record binary")
    out = warc.derive(df, "page_id", "url", "html").collect()
    assert len(out) == 2 * len(rows)
    for r in out:
        (headers, block), = warc.parse(bytes(r["record"]))
        assert block.decode() == r["block"] and headers["WARC-Type"] == r["record_type"] and headers["WARC-Refers-To"] == r["refers_to"]
        assert headers["WARC-Block-Digest"] == warc.digest(block) == r["block_digest"] and int(headers["Content-Length"]) == len(block) == r["content_length"]
        assert ("WARC-Target-URI" in headers) == (r["target_uri"] is not None) and "X" not in headers
    by = {(r["page_id"], r["record_type"]): r for r in out}
    assert by[1, "conversion"]["block"] == "A & B\nOne two three\nfour\na < b\nlink"
    meta = by[1, "metadata"]["block"]
    assert "title: A & B\r\n" in meta and "outlink: /x?a=1&b=2\r\n" in meta and "charset: utf-8\r\n" in meta and "http-header-content-type: text/html; charset=utf-8\r\n" in meta
    assert f"source-payload-digest: {warc.digest(PAGE.encode())}\r\n" in meta
    assert by[1, "metadata"]["linked_to"] == by[1, "conversion"]["record_id"] and by[1, "conversion"]["linked_to"] == by[1, "metadata"]["record_id"]
    assert by[1, "metadata"]["concurrent_to"] == by[1, "metadata"]["refers_to"] and f"conversion-record: {by[1, 'conversion']['record_id']}\r\n" in meta
    assert by[1, "conversion"]["concurrent_to"] is None and b"WARC-Concurrent-To" not in bytes(by[1, "conversion"]["record"])
    assert by[2, "conversion"]["block"] == "" and by[4, "conversion"]["block"] == "plain < text & more"
    assert len(by[5, "conversion"]["block"].split()) == 50000
    assert warc.derive(df.limit(0), "page_id", "url", "html").count() == 0


def test_given_ids_dates_and_headers_are_kept(spark):
    df = spark.createDataFrame([(7, "u", "<p>x", "<urn:uuid:1>", "2020-01-02T03:04:05Z", "HTTP/1.1 404 Gone\r\nX-A: b\r\n")], "k long, u string, p string, rid string, d string, h string")
    for r in warc.derive(df, "k", "u", "p", response_id_col="rid", date_col="d", http_col="h").collect():
        headers, block = warc.parse(bytes(r["record"]))[0]
        assert headers["WARC-Refers-To"] == "<urn:uuid:1>" and headers["WARC-Refers-To-Date"] == "2020-01-02T03:04:05Z"
        assert r["record_type"] == "conversion" or "http-status: HTTP/1.1 404 Gone\r\nhttp-header-x-a: b\r\n" in block.decode()


def test_every_page_has_both_records(spark):
    sf = "/root/testdata/sf0.001"
    out = queries.op6_warc_derivatives(spark, sf)
    assert out.count() == 2 * spark.read.parquet(f"{sf}/pages.parquet").count() and out.select("record_id").distinct().count() == out.count()


class Reader(html.parser.HTMLParser):
    """Text, title and links by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out, self.hidden, self.links, self.titles, self.open_title = [], 0, [], [], False

    def handle_starttag(self, tag, attrs):
        self.hidden += tag in warc.HIDDEN
        self.out.append("\n" if tag in warc.LINES else " " if tag in warc.HIDDEN else "")
        self.links += [v for k, v in attrs if tag == "a" and k == "href" and not self.hidden]
        self.open_title = tag == "title"

    def handle_endtag(self, tag):
        self.hidden -= tag in warc.HIDDEN
        self.out.append("\n" if tag in warc.LINES else "")
        self.open_title = False

    def handle_data(self, data):
        if not self.hidden:
            self.out.append(data)
        if self.open_title:
            self.titles.append(data)

    def handle_comment(self, data):
        self.out.append(" ")

    def handle_decl(self, decl):
        self.out.append(" ")


def test_records_equal_a_plain_builder(spark):
    """Every page of the small table and random pages: each record byte for byte from the standard library's parser."""
    r = random.Random(7)
    piece = lambda: r.choice(["<p>", "</p>", "<b>", "</b>", "<br/>", "a &amp; b ", "word ", "<!-- x <p> -->", "<script>var x = '<p>';</script>", "<style>p {}</style>", "<a href='/u?a=1&amp;b=2'>", "</a>", "<a class=x href=/y>", "<div id=\"i\">", "</div>", "é 😀 ", "\n\t"])
    made = [(10_000 + i, f"http://h/{i}", "<!DOCTYPE html><title>T &lt; " + str(i) + "</title>" + "".join(piece() for _ in range(60))) for i in range(60)]
    pages = [tuple(x) for x in spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("page_id", "url", "html").collect()] + made
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    got = {(x["page_id"], x["record_type"]): x for x in warc.derive(df, "page_id", "url", "html").collect()}
    digest = lambda b: "sha1:" + base64.b32encode(hashlib.sha1(b).digest()).decode()
    name = lambda *xs: f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, chr(0).join(xs))}>"
    for i, url, page in pages:
        reader = Reader()
        reader.feed(page)
        reader.close()
        text = "\n".join(x for x in (re.sub(r"[^\S\n]+", " ", y).strip() for y in "".join(reader.out).split("\n")) if x)
        raw = page.encode()
        response = name(str(i), url, digest(raw))
        ids = {k: name(response, k) for k in ("metadata", "conversion")}
        fields = [("http-status", "HTTP/1.1 200 OK"), ("http-header-content-type", "text/html; charset=utf-8"), ("http-header-content-length", str(len(raw))), ("source-payload-digest", digest(raw)), ("source-payload-length", str(len(raw))), ("conversion-record", ids["conversion"])]
        title = " ".join("".join(reader.titles).split())
        fields += [("title", title)] if "</title" in page.lower() else []
        charset = re.search(r"<meta\b[^>]*charset=[\"']?([\w-]+)", page)
        fields += [("charset", charset[1])] if charset else []
        fields += [("outlink", x) for x in reader.links]
        blocks = {"metadata": "".join(f"{k}: {v}\r\n" for k, v in fields).encode(), "conversion": text.encode()}
        for kind, kind_type in (("metadata", "application/warc-fields"), ("conversion", "text/plain; charset=utf-8")):
            b = blocks[kind]
            head = [("WARC-Type", kind), ("WARC-Record-ID", ids[kind]), ("WARC-Date", "1970-01-01T00:00:00Z"), ("WARC-Target-URI", url), ("WARC-Refers-To", response), ("WARC-Refers-To-Target-URI", url), ("WARC-Refers-To-Date", "1970-01-01T00:00:00Z")]
            head += [("WARC-Concurrent-To", response)] if kind == "metadata" else []
            head += [("WARC-Block-Digest", digest(b)), ("Content-Type", kind_type), ("Content-Length", str(len(b)))]
            want = ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head) + "\r\n").encode() + b + b"\r\n\r\n"
            assert bytes(got[i, kind]["record"]) == want, (i, kind)


def test_unclosed_tags_take_linear_time_and_hide_scripts():
    n = 50_000
    began = time.perf_counter()
    assert warc.page_text("a<script>" + "var x; <script " * n) == "a"
    assert warc.page_text("a" + "<!-- b " * n) == "a"
    assert warc.page_text("<b " * n).split() == ["<b"] * n
    assert warc.page_text("<title>" * n) == ""
    assert warc.page_text("<a href='" * n + ">x").startswith("x")
    assert time.perf_counter() - began < 5


def test_both_readings_agree_where_everything_is_closed(spark):
    r = random.Random(9)
    bits = ["<p>", "</p >", "<B class='x'>", "</b>", "<br/>", "a &amp; b ", "x < y ", "1 > 0 ", "<!-- c <p> -->", "<SCRIPT src=x>var x = '<p>';</Script >", "<style>p {}</style>", "<a title=t href = '/u?a=1'>", "<a/href=x>", "</a>", "<![CDATA[ d ]]>", "<!x>", "<?php y ?>", "</>", "<p-x>", "<abc>", "é", "\n"]
    pages = [x["html"] for x in spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("html").collect()]
    pages += ["<meta charset=utf-8><title>T<!-- c --> &lt;</title>" + "".join(r.choice(bits) for _ in range(r.randrange(40))) + "<p>" for _ in range(400)]
    closed = 0
    for page in pages:
        fast, slow = warc.Page(page), warc.Page.__new__(warc.Page)
        slow.title = slow.titled = slow.charset = None
        slow.links = []
        text = "".join(slow._parts(page))
        lines = (re.sub(r"[^\S\n]+", " ", x).strip() for x in html.unescape(text).split("\n"))
        assert (fast.text, fast.title, fast.charset, fast.links) == ("\n".join(x for x in lines if x), slow.title, slow.charset, slow.links), page
        closed += warc.Page._all_closed(page)
    assert closed > 0.9 * len(pages)
