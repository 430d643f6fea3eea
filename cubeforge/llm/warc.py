"""WARC derivatives: each response gives a metadata record with its headers and links and a plain-text conversion record.

Both refer to the response's record id and carry its target, date and payload digest as its headers have them; each has
a block digest of its own (SHA-1 in base 32, as is usual). Ids are derived from the response's, so that a repeated run
gives equal records. Null url or html count as empty; a repeated row gives repeated records; an empty table gives none.
Other columns are ignored. Markup that is cut off or malformed is read as far as it goes.
"""

from __future__ import annotations

import base64
import hashlib
import html
import json
import re
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.common import table

SCHEMA = "page_id long, kind string, record_id string, refers_to string, target_uri string, payload_digest string, block_digest string, n_bytes long, record binary"
#: Elements that end a line of text, and those whose content is no text.
_BREAKS = "address|article|aside|blockquote|br|dd|div|dl|dt|footer|form|h[1-6]|header|hr|li|main|nav|ol|p|pre|section|table|td|th|title|tr|ul"
_SILENT = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template)\b[^>]*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*>?", re.S | re.I)
_BREAK = re.compile(rf"</?(?:{_BREAKS})\b[^<>]*>", re.I)
_TAG = re.compile(r"</?[A-Za-z][^<>]*>")
_LINK = re.compile(r"""<[A-Za-z][^<>]*?\s(?:href|src)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'<>]+))""", re.I)
_BLANKS = re.compile(r"[^\S\n]+")
_LINES = re.compile(r" ?\n[ \n]*")


def read_page(page: str) -> tuple[str, list[str]]:
    """(text, links) of a page by one pass of compiled patterns; whatever is no tag is text, so nothing can raise."""
    seen = _SILENT.sub(" ", page)
    links = [html.unescape(a or b or c) for a, b, c in _LINK.findall(seen)]
    text = html.unescape(_TAG.sub("", _BREAK.sub("\n", seen)))
    return _LINES.sub("\n", _BLANKS.sub(" ", text)).strip(" \n"), links


def digest(block: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(block).digest()).decode()


def record(headers: dict[str, str], block: bytes, sums: str | None = None) -> bytes:
    lines = "".join(f"{k}: {v}\r\n" for k, v in {**headers, "WARC-Block-Digest": sums or digest(block), "Content-Length": str(len(block))}.items())
    return b"WARC/1.1\r\n" + lines.encode() + b"\r\n" + block + b"\r\n\r\n"


def response_of(url: str, page: str, date: str, source_headers: dict[str, str] | None = None) -> bytes:
    """A response record of a page; for sources that have the page alone."""
    payload = page.encode("utf-8", "surrogatepass")
    http = {"Content-Type": "text/html; charset=utf-8", **(source_headers or {}), "Content-Length": str(len(payload))}
    block = b"HTTP/1.1 200 OK\r\n" + "".join(f"{k}: {v}\r\n" for k, v in http.items()).encode() + b"\r\n" + payload
    name = uuid.UUID(bytes=hashlib.sha1(url.encode("utf-8", "surrogatepass") + b"\0" + payload).digest()[:16], version=5)
    head = {"WARC-Type": "response", "WARC-Record-ID": f"<urn:uuid:{name}>", "WARC-Date": date, "WARC-Target-URI": re.sub(r"\s", "%20", url)}
    return record(head | {"WARC-Payload-Digest": digest(payload), "Content-Type": "application/http; msgtype=response"}, block)


def parse(raw: bytes) -> tuple[dict[str, str], list[str], bytes]:
    """(record headers, HTTP status and header lines, payload) of a response record; what is missing is empty."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "replace").split("\r\n")[1:]
    headers = {k.strip(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
    size = headers.get("Content-Length", "")
    block = rest[: int(size)] if size.isdigit() else rest
    http, _, payload = block.partition(b"\r\n\r\n")
    return headers, http.decode("utf-8", "replace").split("\r\n"), payload


def derive(raw: bytes) -> list[tuple]:
    """The metadata and the conversion record of one response record."""
    headers, http, payload = parse(raw)
    source, target, date = headers.get("WARC-Record-ID"), headers.get("WARC-Target-URI", ""), headers.get("WARC-Date", "")
    text, links = read_page(payload.decode("utf-8", "replace"))
    own = headers.get("WARC-Payload-Digest") or digest(payload)
    meta = json.dumps({"http-headers": http, "links": links, "n-chars": len(text)}, ensure_ascii=False)
    out = []
    for kind, block, content in (("metadata", meta, "application/json"), ("conversion", text, "text/plain; charset=utf-8")):
        data = block.encode("utf-8", "surrogatepass")
        name = f"<urn:uuid:{uuid.UUID(bytes=hashlib.sha1(f'{kind} {source}'.encode()).digest()[:16], version=5)}>"
        sums = digest(data)
        head = {"WARC-Type": kind, "WARC-Record-ID": name, "WARC-Date": date, "WARC-Target-URI": target}
        head |= {"WARC-Refers-To": source} if source else {}
        full = record(head | {"WARC-Payload-Digest": own, "Content-Type": content}, data, sums)
        out.append((kind, name, source, target, own, sums, len(data), full))
    return out


def derivatives(responses: DataFrame) -> DataFrame:
    """Two records for each row (page_id, response) of response records; a null record is read as an empty one."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            rows = [(i, *r) for i, raw in zip(p["page_id"], p["response"], strict=True) for r in derive(bytes(raw or b""))]
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in SCHEMA.split(", ")])

    return responses.select("page_id", "response").mapInPandas(run, SCHEMA)


def page_derivatives(pages: DataFrame, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """`derivatives` of pages that have no headers of their own: each is wrapped as a response under a fixed date and read again, in one pass."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            rows = [(i, *r) for i, u, h in zip(p["page_id"], p["url"], p["html"], strict=True) for r in derive(response_of(u or "", h or "", date))]
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in SCHEMA.split(", ")])

    return pages.select("page_id", "url", "html").mapInPandas(run, SCHEMA)


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return page_derivatives(table(spark, sf_dir, "pages")).withColumn("record_sha256", F.sha2("record", 256)).drop("record")
