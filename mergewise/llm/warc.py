"""WARC derivatives: every response record gives a linked metadata record and a plain-text conversion record.

Both refer to the response (WARC-Refers-To with its id, target URI and date). The metadata record stands beside the response
(WARC-Concurrent-To, which the format does not allow on conversions) and names the conversion in its block, which also keeps the response's HTTP
status and headers, its payload digest, the title, the character set and the links; the conversion block is the page's text. Ids are name-based
UUIDs of the response id and kind, so reruns agree. Digests are SHA-1 in base 32.

Each row is converted on its own, in one pass over the page, so there is no shuffle and nothing grows with the input. Defined cases: a null
payload counts as empty; a null URI leaves out its headers; control characters in header values are percent-encoded; a tag without an end is text; a
comment, script, style, noscript or template element without an end reaches to the end of the page and is no text; texts of any length are read
whole; repeated rows give repeated records; an empty table gives no records; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import html
import re
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import bounded_batches, text_slices

VERSION = "WARC/1.1"
#: Elements whose content is no text, and elements that begin and end lines.
HIDDEN = frozenset(("script", "style", "noscript", "template"))
LINES = frozenset("p div br li ul ol tr table h1 h2 h3 h4 h5 h6 article section nav header footer title blockquote pre hr dd dt dl option body head".split())
_NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
_CHARSET = re.compile(r"\bcharset\s*=\s*[\"']?([\w-]+)", re.I)
_HREF = re.compile(r"\shref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_LOWER = {i: i + 32 for i in range(65, 91)}
# the same reading as Page._parts by expressions, for pages in which everything that opens is closed (only there do they take linear time)
_HIDE = re.compile(rf"<!--.*?-->|<({'|'.join(sorted(HIDDEN))})(?=[\s/>])[^>]*>.*?</\1[^>]*>|<!\[cdata\[|<!doctype[^>]*>", re.S | re.I)
_LINE = re.compile(rf"</?(?:{'|'.join(sorted(LINES))})(?=[\s/>])[^>]*>", re.I)
_TAG = re.compile(r"<[a-zA-Z/!?][^>]*>")
_ANCHOR, _META = re.compile(r"<a(?=[\s/>])[^>]*>", re.I), re.compile(r"<meta(?=[\s/>])[^>]*>", re.I)
_TITLE = re.compile(r"<title(?=[\s/>])[^>]*>(.*?)</title", re.S | re.I)
_OPENED = re.compile(r"<[a-zA-Z/!?]")
SCHEMA = "record_type string, record_id string, refers_to string, concurrent_to string, linked_to string, target_uri string, content_type string, content_length long, block_digest string, source_digest string, block string, record binary"


def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(*names: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, chr(0).join(names))}>"


def _value(v: str) -> str:
    return re.sub(r"[\x00-\x1f\x7f]", lambda m: f"%{ord(m[0]):02X}", v)


class Page:
    """What a page shows: text (one line for each block, runs of blanks as one, no empty lines), title, charset and links."""

    def __init__(self, page: str):
        self.title = self.titled = self.charset = None
        self.links: list[str] = []
        text = self._closed(page) if self._all_closed(page) else "".join(self._parts(page))
        lines = (re.sub(r"[^\S\n]+", " ", x).strip() for x in html.unescape(text).split("\n"))
        self.text = "\n".join(x for x in lines if x)

    @staticmethod
    def _all_closed(page: str) -> bool:
        lowered = page.lower()
        if _OPENED.search(page, page.rfind(">") + 1) or page.rfind("<!--") > page.rfind("-->") - 4 and "<!--" in page:
            return False
        return all(lowered.rfind(f"<{n}") < lowered.rfind(f"</{n}") or f"<{n}" not in lowered for n in (*HIDDEN, "title"))

    def _closed(self, page: str) -> str:
        shown = _HIDE.sub(" ", page)
        for tag in _ANCHOR.findall(shown):
            if found := _HREF.search(tag):
                self.links.append(html.unescape(next(x for x in found.groups() if x is not None)))
        self.charset = next((found[1] for tag in _META.findall(shown) if (found := _CHARSET.search(tag))), None)
        if title := _TITLE.search(shown):
            self.title = " ".join(Page(title[1]).text.split())
        return _TAG.sub("", _LINE.sub("\n", shown))

    def _parts(self, page: str):
        lowered = page.translate(_LOWER)
        at, size, ended = 0, len(page), False  # ended: no > follows
        while at < size:
            begin = page.find("<", at)
            if begin < 0:
                break
            yield page[at:begin]
            if page.startswith("<!--", begin):
                end = page.find("-->", begin + 4)
                yield " "
                at = size if end < 0 else end + 3
                continue
            if lowered.startswith("<![cdata[", begin):
                yield " "
                at = begin + 9
                continue
            found = _NAME.match(page, begin)
            if found is None and page[begin + 1 : begin + 2] not in ("!", "?", "/"):
                yield "<"
                at = begin + 1
                continue
            end = -1 if ended else page.find(">", begin)
            if end < 0:
                ended = True
                yield "<"
                at = begin + 1
                continue
            at = end + 1
            if found is None:
                yield " " if lowered.startswith("<!doctype", begin) else ""
                continue
            name, opens = found[1].translate(_LOWER), page[begin + 1] != "/"
            if opens and name in HIDDEN:
                close = lowered.find(f"</{name}", at)
                end = page.find(">", close) if close >= 0 else -1
                yield " "
                at = size if end < 0 else end + 1
                continue
            if opens:
                self._tag(name, page, lowered, begin, at)
            yield "\n" if name in LINES else ""
        yield page[at:]

    def _tag(self, name: str, page: str, lowered: str, begin: int, end: int) -> None:
        if name == "a" and (found := _HREF.search(page, begin, end)):
            self.links.append(html.unescape(next(x for x in found.groups() if x is not None)))
        elif name == "meta" and self.charset is None and (found := _CHARSET.search(page, begin, end)):
            self.charset = found[1]
        elif name == "title" and self.titled is None:
            self.titled = close = lowered.find("</title", end)  # looked for once: where the first is not closed, none is
            self.title = " ".join(Page(page[end:close]).text.split()) if close >= 0 else None


def page_text(page: str) -> str:
    return Page(page).text


def serialize(headers: list[tuple[str, str | None]], block: bytes) -> bytes:
    head = "".join(f"{k}: {_value(v)}\r\n" for k, v in headers if v is not None)
    return f"{VERSION}\r\n{head}\r\n".encode() + block + b"\r\n\r\n"


def parse(data: bytes) -> list[tuple[dict[str, str], bytes]]:
    """Records of concatenated bytes: headers and block."""
    out, at = [], 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode().split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no record at {at}")
        headers = dict(x.split(": ", 1) for x in lines[1:])
        size = int(headers["Content-Length"])
        out.append((headers, data[end + 4 : end + 4 + size]))
        at = end + 4 + size + 4
    return out


def derive_one(response_id: str, uri: str | None, date: str, http: str, payload: str) -> list[dict]:
    """The metadata and conversion records of one response. http: status line and header lines of the response."""
    raw = payload.encode("utf-8", "surrogatepass")
    source = digest(raw)
    meta_id, conv_id = record_id(response_id, "metadata"), record_id(response_id, "conversion")
    page = Page(payload)
    status, *lines = [x for x in http.replace("\r\n", "\n").split("\n") if x]
    fields = [("http-status", status), *((f"http-header-{k.strip().lower()}", v.strip()) for k, _, v in (x.partition(":") for x in lines)), ("source-payload-digest", source), ("source-payload-length", str(len(raw)))]
    fields += [("conversion-record", conv_id)]
    fields += [("title", page.title)] if page.title is not None else []
    fields += [("charset", page.charset)] if page.charset else []
    fields += [("outlink", x) for x in page.links]
    blocks = [("metadata", meta_id, conv_id, "application/warc-fields", "".join(f"{k}: {_value(v)}\r\n" for k, v in fields)), ("conversion", conv_id, meta_id, "text/plain; charset=utf-8", page.text)]
    out = []
    for kind, own, other, content, block in blocks:
        body = block.encode("utf-8", "surrogatepass")
        beside = response_id if kind == "metadata" else None
        headers = [
            ("WARC-Type", kind), ("WARC-Record-ID", own), ("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Refers-To", response_id), ("WARC-Refers-To-Target-URI", uri), ("WARC-Refers-To-Date", date),
            ("WARC-Concurrent-To", beside), ("WARC-Block-Digest", digest(body)), ("Content-Type", content), ("Content-Length", str(len(body))),
        ]
        out.append({"record_type": kind, "record_id": own, "refers_to": response_id, "concurrent_to": beside, "linked_to": other, "target_uri": uri, "content_type": content, "content_length": len(body), "block_digest": digest(body), "source_digest": source, "block": block, "record": serialize(headers, body)})
    return out


def derive(df: DataFrame, id_col: str, uri_col: str, payload_col: str, date: str = "1970-01-01T00:00:00Z", response_id_col: str | None = None, date_col: str | None = None, http_col: str | None = None) -> DataFrame:
    """Two rows for each response: id and SCHEMA. Without a response id, one is named after the id, URI and payload digest; without HTTP headers, a plain 200 response is taken."""
    bounded_batches(df.sparkSession)
    part = lambda c, n: (F.col(c).cast("string") if c else F.lit(None).cast("string")).alias(n)
    src = df.select(F.col(id_col).alias("_id"), part(uri_col, "_uri"), part(payload_col, "_text"), part(response_id_col, "_rid"), part(date_col, "_date"), part(http_col, "_http"))

    def run(batches):
        names = [x.split(" ")[0] for x in SCHEMA.split(", ")]
        for b in text_slices(batches, "_text"):
            rows, at = [], []
            for i, r in enumerate(b.to_pylist()):
                payload = r["_text"] or ""
                rid = r["_rid"] or record_id(str(r["_id"]), r["_uri"] or "", digest(payload.encode("utf-8", "surrogatepass")))
                http = r["_http"] or f"HTTP/1.1 200 OK\nContent-Type: text/html; charset=utf-8\nContent-Length: {len(payload.encode('utf-8', 'surrogatepass'))}"
                rows += derive_one(rid, r["_uri"], r["_date"] or date, http, payload)
                at += [i, i]
            kinds = {"content_length": pa.int64(), "record": pa.binary()}
            cols = [pa.array([x[n] for x in rows], kinds.get(n, pa.string())) for n in names]
            yield pa.RecordBatch.from_arrays([b.column("_id").take(pa.array(at, pa.int64())), *cols], names=[id_col, *names])

    return src.mapInArrow(run, f"`{id_col}` {src.schema['_id'].dataType.simpleString()}, {SCHEMA}")
