"""WARC derivatives: every response record gets a metadata record and a plain-text conversion record linked to it.

Both derivatives name their response (``WARC-Refers-To``, its target URI and date), carry its HTTP status line and headers
(in the metadata's fields, and as extension headers of the conversion) and its payload digest, and have digests and a record
id of their own that depend only on their content, so reruns give equal records.  :func:`response_records` gives the
responses themselves as records under the ids that the derivatives refer to.
The conversion is all text that a browser may show, forms, controls and noscript included; hidden elements, scripts, styles,
templates, the head and fallbacks of embedded media are left out.  One Arrow pass; nothing is shuffled.

Defined results: null or blank html is a response with an empty payload, whose conversion is empty; null urls become the
empty target; repeated rows give equal records (the response's id also covers its row id); line ends inside a title, link or
header become blanks; other columns are ignored; empty input gives empty output.
"""

from __future__ import annotations

import base64
import hashlib
import html as entities
import re
import uuid
from collections.abc import Iterator
from urllib.parse import urljoin

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .html_mincut import UNRENDERED, blocks_of

TITLE = re.compile(r"<title[^>]*>(.*?)</title", re.I | re.S)
LANG = re.compile(r"<html[^>]*\blang\s*=\s*[\"']?([A-Za-z-]+)", re.I)
LINK = re.compile(r"<a\b[^>]*?\bhref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
COMMENT = re.compile(r"<!--.*?(?:-->|\Z)", re.S)
END = "\r\n"


def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(*parts: str) -> str:
    return f"<urn:uuid:{uuid.UUID(bytes=hashlib.sha1('\x00'.join(parts).encode()).digest()[:16], version=5)}>"


def responses(pages: DataFrame, id_col: str = "page_id", url: str = "url", html: str = "html", date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """The pages as response records: ``id, target_uri, date, http_headers, payload``."""
    body = F.coalesce(F.col(html), F.lit(""))
    length = F.octet_length(body).cast("string")
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), length, F.lit(END))
    return pages.select(F.col(id_col), F.coalesce(F.col(url), F.lit("")).alias("target_uri"), F.lit(date).alias("date"), http.alias("http_headers"), body.alias("payload"))


def _record(kind: str, headers: list[tuple[str, str]], block: str) -> tuple[str, str, str]:
    """Record id, block digest and the whole record without its closing line ends."""
    data = block.encode()
    own = digest(data)
    named = dict(headers)
    rid = record_id(kind, named["WARC-Refers-To"], own)
    head = [("WARC-Type", kind), ("WARC-Record-ID", rid), *headers, ("WARC-Block-Digest", own), ("Content-Length", str(len(data)))]
    return rid, own, "WARC/1.1" + END + "".join(f"{k}: {v}{END}" for k, v in head) + END + block


def _source_headers(http: str) -> list[str]:
    """Status line and headers of a response, one a line."""
    return [" ".join(x.split()) for x in http.split(END) if x.strip()] or ["HTTP/1.1 200"]


def response_records(source: DataFrame, id_col: str = "page_id") -> DataFrame:
    """``id, record_id, payload_digest, block_digest, record``: the responses as whole records, headers and payload."""
    kind = dict(source.dtypes)[id_col]
    names = [id_col, "record_id", "payload_digest", "block_digest", "record"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in names]
            for key, uri, date, http, payload in zip(*[batch.column(i).to_pylist() for i in range(5)], strict=True):
                uri, own = "".join(uri.split()), digest(payload.encode())
                block = END.join(_source_headers(http)) + END + END + payload
                rid, whole = record_id("response", str(key), uri, date, own), digest(block.encode())
                head = [("WARC-Type", "response"), ("WARC-Record-ID", rid), ("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Payload-Digest", own), ("WARC-Block-Digest", whole),
                        ("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block.encode())))]
                record = "WARC/1.1" + END + "".join(f"{k}: {v}{END}" for k, v in head) + END + block
                for column, value in zip(out, (key, rid, own, whole, record), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], batch.column(0).type), *[pa.array(c, pa.string()) for c in out[1:]]], names)

    return source.select(id_col, "target_uri", "date", "http_headers", "payload").mapInArrow(run, f"`{id_col}` {kind}, record_id string, payload_digest string, block_digest string, record string")


def derivatives(source: DataFrame, id_col: str = "page_id", links: bool = True) -> DataFrame:
    """Two rows per response: ``id, kind, record_id, refers_to, target_uri, source_digest, block_digest, n_bytes, content, record``."""
    names = [id_col, "kind", "record_id", "refers_to", "target_uri", "source_digest", "block_digest", "n_bytes", "content", "record"]
    kind = dict(source.dtypes)[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in names]
            for key, uri, date, http, payload in zip(*[batch.column(i).to_pylist() for i in range(5)], strict=True):
                uri = "".join(uri.split())
                data = payload.encode()
                payload_digest = digest(data)
                parent = record_id("response", str(key), uri, date, payload_digest)
                common = [("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Refers-To", parent), ("WARC-Refers-To-Target-URI", uri), ("WARC-Refers-To-Date", date)]
                visible = COMMENT.sub("", payload)
                title, lang = TITLE.search(visible), LANG.search(visible)
                fields = [("source-payload-digest", payload_digest), ("source-payload-length", str(len(data)))]
                status, *lines = _source_headers(http)
                fields += [("source-status", status), *(("source-header", x) for x in lines)]
                carried = [("X-Source-Status", status), *(("X-Source-Header", x) for x in lines)]
                if title:
                    fields.append(("title", " ".join(entities.unescape(title[1]).split())))
                if lang:
                    fields.append(("language", lang[1]))
                if links:
                    for a, b, c in LINK.findall(visible):
                        try:
                            target = urljoin(uri, entities.unescape(a or b or c).strip())
                        except ValueError:
                            continue
                        fields.append(("outlink", "".join(target.split()) + " L a/@href"))
                meta = "".join(f"{k}: {v}{END}" for k, v in fields)
                text = "\n".join(b.text for b in blocks_of(payload, UNRENDERED, unread_silent=False))
                for record_kind, mime, block, more in (
                    ("metadata", "application/warc-fields", meta, []),
                    ("conversion", "text/plain; charset=utf-8", text, [("WARC-Source-Payload-Digest", payload_digest), *carried]),
                ):
                    rid, own, whole = _record(record_kind, [*common, *more, ("Content-Type", mime)], block)
                    for column, value in zip(out, (key, record_kind, rid, parent, uri, payload_digest, own, len(block.encode()), block, whole), strict=True):
                        column.append(value)
            types = [batch.column(0).type, *[pa.string()] * 6, pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], names)

    schema = f"`{id_col}` {kind}, kind string, record_id string, refers_to string, target_uri string, source_digest string, block_digest string, n_bytes bigint, content string, record string"
    return source.select(id_col, "target_uri", "date", "http_headers", "payload").mapInArrow(run, schema)


def write(records: DataFrame, path: str) -> None:
    """Sink: gzip-compressed WARC files, one per partition, in any store that Spark writes to."""
    records.select("record").write.option("lineSep", END + END).option("compression", "gzip").text(path)


def parse(data: str) -> list[tuple[dict[str, str], str]]:
    """Headers and block of every record in a file's text (the reading side of :func:`write`)."""
    raw, at, out = data.encode(), 0, []
    while at < len(raw):
        stop = raw.index(b"\r\n\r\n", at)
        lines = raw[at:stop].decode().split(END)
        headers = {}
        for name, value in (x.split(": ", 1) for x in lines[1:]):  # a header that repeats keeps all its values
            headers[name] = f"{headers[name]}\n{value}" if name in headers else value
        size = int(headers["Content-Length"])
        out.append((headers, raw[stop + 4 : stop + 4 + size].decode()))
        at = stop + 8 + size
    return out
