"""WARC derivatives: a metadata record and a plain-text conversion record for every response record.

Both refer to their response by its record id, which is kept as it came; the metadata record also names the conversion, and
holds the source's record headers, HTTP status and headers, digests, title, language and links as JSON. Record ids of
derivatives are name-based (they follow from the response's id), so building twice gives the same records.

Records are rows (see ``RECORD``); ``to_bytes`` writes one as WARC/1.1, ``parse`` reads a file's bytes back, gzipped by record
or plain, and ``read_warcs`` does so for a folder of files.

Defined results: a null url or html is empty and still gives both records; an empty page has an empty conversion. A repeated
response repeats its derivatives. Markup that is cut short (an open tag or script at the end) counts as markup to the end.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import html as html_lib
import json
import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import table

#: A record: the named headers a user filters by, all headers in order, and the block.
RECORD = T.StructType(
    [
        T.StructField("record_id", T.StringType()),
        T.StructField("record_type", T.StringType()),
        T.StructField("target_uri", T.StringType()),
        T.StructField("date", T.StringType()),
        T.StructField("headers", T.ArrayType(T.StructType([T.StructField("name", T.StringType()), T.StructField("value", T.StringType())]))),
        T.StructField("block", T.BinaryType()),
    ]
)
_SPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")  #: RFC 4122's name space for URLs
EPOCH = "1970-01-01T00:00:00Z"


def record_id(name: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(_SPACE, name)}>"


def digest(block: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(block).digest()).decode()


def split_http(block: bytes) -> tuple[str, list[tuple[str, str]], bytes]:
    """Status line, headers and payload of an HTTP response block."""
    head, sep, payload = block.partition(b"\r\n\r\n")
    if not sep:
        return "", [], block
    lines = head.decode("utf-8", "replace").split("\r\n")
    pairs = [x.split(":", 1) for x in lines[1:] if ":" in x]
    return lines[0], [(k.strip(), v.strip()) for k, v in pairs], payload


_HIDDEN = re.compile(r"<!--.*?(?:-->|\Z)|<svg\b[^>]*/>|<(script|style|noscript|template|svg|textarea)\b.*?(?:</\1\s*>|\Z)", re.S | re.I)
#: After the hidden elements are gone: the end tag of a head may be left out, so anything that can't be in one ends it.
_HEAD = re.compile(r"<head(?=[\s/>])[^>]*(?:>|\Z)(?:\s++|<(?:base|basefont|bgsound|link|meta)\b[^>]*(?:>|\Z)|<title\b.*?(?:</title\s*>|\Z))*+(?:</head\s*>)?", re.S | re.I)
_BREAK = re.compile(r"</?(?:p|div|br|li|ul|ol|h[1-6]|tr|table|section|article|nav|header|footer|blockquote|pre|hr|dl|dt|dd|figure|main|aside|form)\b[^>]*(?:>|\Z)", re.I)
_TAG = re.compile(r"<[a-z/!?][^>]*(?:>|\Z)", re.I)
_BLANKS = re.compile(" {2,}")
_LINES = re.compile(r" ?\n[ \n]*")
_TITLE = re.compile(r"<title\b[^>]*>(.*?)</title\s*>", re.S | re.I)
_LANG = re.compile(r"<html\b[^<>]*?\blang\s*=\s*[\"']?([A-Za-z0-9-]+)", re.I)
_LINK = re.compile(r"<(a|img|link|script|iframe)\b[^<>]*?\b(href|src)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_SCRIPT = re.compile(r"(<(script|style)\b[^>]*>).*?(?:</\2\s*>|\Z)|<!--.*?(?:-->|\Z)", re.S | re.I)


def plain_text(page: str) -> str:
    """Visible text: block elements end lines, hidden elements go, references are resolved last."""
    text = _HEAD.sub(" ", _HIDDEN.sub(" ", page))
    text = _TAG.sub("", _BREAK.sub("\n", text.replace("\n", " ")))
    text = html_lib.unescape(text)
    for c in "\t\r\f\v\xa0":
        text = text.replace(c, " ")
    return _LINES.sub("\n", _BLANKS.sub(" ", text)).strip()


def page_facts(page: str) -> dict:
    title, lang = _TITLE.search(page), _LANG.search(page)
    shown = _SCRIPT.sub(lambda m: m[1] or "", page)
    links = [{"element": m[1].lower(), "url": html_lib.unescape(m[3] or m[4] or m[5] or "")} for m in _LINK.finditer(shown)]
    return {"title": " ".join(html_lib.unescape(title[1]).split()) if title else None, "lang": lang[1] if lang else None, "links": links}


def charset(headers: list[tuple[str, str]]) -> str:
    for k, v in headers:
        if k.lower() == "content-type" and (m := re.search(r"charset\s*=\s*\"?([\w-]+)", v, re.I)):
            try:
                "".encode(m[1])
                return m[1]
            except LookupError:
                break
    return "utf-8"


def derive(response: dict) -> list[dict]:
    """The metadata and the conversion record of one response record."""
    source, uri, date = response["record_id"] or "", response["target_uri"] or "", response["date"] or EPOCH
    block = response["block"] or b""
    status, http, payload = split_http(block)
    page = payload.decode(charset(http), "replace")
    text = plain_text(page).encode()
    ids = {kind: record_id(f"{source} {uri} {kind}") for kind in ("metadata", "conversion")}
    facts = {
        "Source": {"Headers": [[h["name"], h["value"]] for h in response["headers"] or []], "Block-Digest": digest(block), "Block-Length": len(block)},
        "HTTP": {"Status": status, "Headers": [list(h) for h in http], "Payload-Digest": digest(payload), "Payload-Length": len(payload)},
        "HTML": page_facts(page),
        "Conversion": {"Record-ID": ids["conversion"], "Block-Digest": digest(text), "Block-Length": len(text)},
    }
    facts = json.dumps(facts, ensure_ascii=False, sort_keys=True).encode()
    out = []
    for kind, content, body in (("metadata", "application/json", facts), ("conversion", "text/plain; charset=utf-8", text)):
        own = [
            ("WARC-Type", kind),
            ("WARC-Record-ID", ids[kind]),
            ("WARC-Refers-To", source),
            ("WARC-Target-URI", uri),
            ("WARC-Date", date),
            ("WARC-Block-Digest", digest(body)),
            ("Content-Type", content),
            ("Content-Length", str(len(body))),
        ]
        if kind == "conversion" and facts:
            own.insert(3, ("WARC-Concurrent-To", ids["metadata"]))
        headers = [{"name": k, "value": re.sub(r"[\r\n]+", " ", v)} for k, v in own if v]
        out.append({"record_id": ids[kind], "record_type": kind, "target_uri": uri, "date": date, "headers": headers, "block": body})
    return out


def _arrow_schema():
    import pyarrow as pa

    pair = pa.struct([("name", pa.string()), ("value", pa.string())])
    return pa.schema([("record_id", pa.string()), ("record_type", pa.string()), ("target_uri", pa.string()), ("date", pa.string()), ("headers", pa.list_(pair)), ("block", pa.binary())])


def build_derivatives(records: DataFrame, rows_at_once: int = 256) -> DataFrame:
    """Metadata and conversion records of all response records in ``records`` (rows of ``RECORD``; further columns are ignored)."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for at in range(0, b.num_rows, rows_at_once):
                out = [x for row in b.slice(at, rows_at_once).to_pylist() for x in derive(row)]
                yield pa.RecordBatch.from_pylist(out, schema=_arrow_schema())

    return records.where("record_type = 'response'").select(*RECORD.names).mapInArrow(run, RECORD)


def responses_from_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", date: str = EPOCH) -> DataFrame:
    """Response records of stored pages, in DataFrame operations: the block is an HTTP response with the page as payload."""
    body = F.coalesce(F.col(html_col), F.lit("")).cast("binary")
    uri = F.coalesce(F.col(url_col), F.lit(""))
    raw = F.md5(F.concat_ws("|", F.coalesce(F.col(id_col).cast("string"), F.lit("")), uri).cast("binary"))
    name = F.concat(F.lit("<urn:uuid:"), F.regexp_replace(raw, "^(.{8})(.{4})(.{4})(.{4})(.{12})$", "$1-$2-$3-$4-$5"), F.lit(">"))
    head = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n")).cast("binary")
    block = F.concat(head, body)
    pair = lambda k, v: F.struct(F.lit(k).alias("name"), v.alias("value"))
    return pages.select(
        name.alias("record_id"), F.lit("response").alias("record_type"), uri.alias("target_uri"), F.lit(date).alias("date"),
        F.array(
            pair("WARC-Type", F.lit("response")), pair("WARC-Record-ID", name), pair("WARC-Target-URI", uri), pair("WARC-Date", F.lit(date)),
            pair("Content-Type", F.lit("application/http; msgtype=response")), pair("Content-Length", F.octet_length(block).cast("string")),
        ).alias("headers"),
        block.alias("block"),
    )


def to_bytes(record: dict, compress: bool = False) -> bytes:
    head = "".join(f"{h['name']}: {h['value']}\r\n" for h in record["headers"])
    out = b"WARC/1.1\r\n" + head.encode() + b"\r\n" + (record["block"] or b"") + b"\r\n\r\n"
    return gzip.compress(out, mtime=0) if compress else out


def parse(data: bytes) -> list[dict]:
    """All records of a WARC file's bytes, plain or gzipped; a header that is cut short raises ValueError."""
    if data[:2] == b"\x1f\x8b":
        data = gzip.decompress(data)  # reads all members
    out, at = [], 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at)
        if not data.startswith(b"WARC/", at) or end < 0:
            raise ValueError(f"no WARC record at byte {at}")
        headers = []
        for line in data[at:end].decode("utf-8", "replace").split("\r\n")[1:]:
            if line[:1] in " \t" and headers:
                headers[-1]["value"] += " " + line.strip()
            elif ":" in line:
                k, v = line.split(":", 1)
                headers.append({"name": k.strip(), "value": v.strip()})
        named = {h["name"].lower(): h["value"] for h in headers}
        size = int(named["content-length"])
        out.append(
            {"record_id": named.get("warc-record-id"), "record_type": named.get("warc-type"), "target_uri": named.get("warc-target-uri", ""),
             "date": named.get("warc-date"), "headers": headers, "block": data[end + 4 : end + 4 + size]}
        )
        at = end + 4 + size
        while data.startswith(b"\r\n", at):
            at += 2
    return out


def read_warcs(spark: SparkSession, path: str) -> DataFrame:
    """Records of every WARC file under ``path``, one file at a time in a task."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for data in b.column(0):
                yield pa.RecordBatch.from_pylist(parse(data.as_py()), schema=_arrow_schema())

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, RECORD)


def warc_bytes(records: DataFrame, compress: bool = True) -> DataFrame:
    """One binary column, ``warc``: each record as it stands in a file; files are their concatenation."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([to_bytes(r, compress) for r in b.to_pylist()], pa.binary())], ["warc"])

    return records.select(*RECORD.names).mapInArrow(run, "warc binary")


def op4_warc_derivatives(spark, sf_dir: str) -> DataFrame:
    out = build_derivatives(responses_from_pages(table(spark, sf_dir, "pages")))
    value = lambda name: F.element_at(F.filter("headers", lambda h: h["name"] == name), 1)["value"]
    return out.select(
        "record_id", "record_type", value("WARC-Refers-To").alias("refers_to"), "target_uri", "date",
        value("WARC-Block-Digest").alias("block_digest"), value("Content-Type").alias("content_type"),
        F.octet_length("block").cast("long").alias("content_length"), F.decode("block", "UTF-8").alias("content"),
    )
