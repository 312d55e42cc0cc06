"""WARC derivatives: responses become linked metadata and plain-text conversion records.

A response record is read from its bytes, its block and payload digests are tested, and two records come out that
refer to it: `metadata` (the source's headers that matter, sizes, detected title and language) and `conversion` (the
page's text). Both keep the target URI and date of the source, carry WARC-Refers-To with its record id, the source's
digests, and ids and digests of their own. Record ids are name-based (a response's from page id, url and payload
digest), so a second run gives the same records and pages that differ never share one.

Readers and writers: a WARC file is a sequence of records, each of them alone in a gzip member or plain. Files are
written by Spark's text writer, so they are committed like any other output and may lie in any store. Readers work
through a file member by member and hold one record at a time beside the stored bytes.

Defined results: a null record or one that is no response gives nothing. A damaged record (cut off, bad header,
digest that doesn't match) gives one metadata record that names the fault, and no conversion. Null url, html and ids
become empty values. Repeated rows give repeated records. An empty table gives an empty table. Texts are never cut.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import html as entities
import re
import uuid
import zlib
from collections.abc import Iterator
from itertools import islice

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VERSION = "WARC/1.1"
NAMESPACE = uuid.UUID("6f1d0c5e-4b52-5f0e-9a51-2f6c1f6f8a11")
DATE = "2024-01-01T00:00:00Z"
READ_BYTES, HEADER_BYTES = 1 << 20, 1 << 16
EMPTY_MEMBER = gzip.compress(b"", mtime=0)

_BREAK = re.compile(r"</?(?:p|div|h[1-6]|li|ul|ol|dl|dt|dd|br|hr|tr|td|th|table|section|article|aside|header|footer|nav|main|form|blockquote|pre|figure|figcaption|address|title|option)\b[^>]*>", re.I)
_DROP = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|title)\b[^>]*>.*?(?:</\1\s*>|\Z)|<head\b[^>]*>.*?</head\s*>", re.I | re.S)
_TAG = re.compile(r"<[/!?a-zA-Z][^<>]*>")
_TITLE = re.compile(r"<title\b[^>]*>(.*?)</title", re.I | re.S)
_LANG = re.compile(r"<html\b[^>]*\blang\s*=\s*[\"']?([A-Za-z-]+)", re.I)


def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(*name: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, chr(0).join(name))}>"


def build_record(headers: list[tuple[str, str]], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in [*headers, ("Content-Length", str(len(block)))])
    return f"{VERSION}\r\n{head}\r\n".encode() + block + b"\r\n\r\n"


def parse_record(data: bytes, start: int = 0) -> tuple[list[tuple[str, str]], bytes, int]:
    """Headers (in order, repeated ones kept) and block of the record at start, and where the next one starts."""
    end = data.find(b"\r\n\r\n", start)
    if not data.startswith(b"WARC/", start) or end < 0:
        raise ValueError("no WARC header")
    headers: list[tuple[str, str]] = []
    for line in data[start:end].decode("utf-8", "replace").split("\r\n")[1:]:
        if line[:1] in (" ", "\t") and headers:
            headers[-1] = headers[-1][0], headers[-1][1] + " " + line.strip()
            continue
        name, colon, value = line.partition(":")
        if not colon:
            raise ValueError("a header line has no colon")
        headers.append((name.strip(), value.strip()))
    size = first(headers, "Content-Length")
    if size is None or not size.isdigit():
        raise ValueError("no content length")
    at = end + 4
    block = data[at : at + int(size)]
    if len(block) < int(size):
        raise ValueError("the block is cut off")
    at += int(size)
    return headers, block, at + (4 if data[at : at + 4] == b"\r\n\r\n" else 0)


def first(headers: list[tuple[str, str]], name: str) -> str | None:
    return next((v for k, v in headers if k.lower() == name.lower()), None)


def split_http(block: bytes) -> tuple[str, list[tuple[str, str]], bytes]:
    """Status line, headers and payload of an HTTP response."""
    head, gap, payload = block.partition(b"\r\n\r\n")
    if not gap or not head.startswith(b"HTTP/"):
        raise ValueError("no HTTP header")
    status, *lines = head.decode("latin-1").split("\r\n")
    return status, [(k.strip(), v.strip()) for k, _, v in (x.partition(":") for x in lines)], payload


def plain_text(source: str) -> str:
    """All text of a page: one line a block, white space inside as one space, blank lines dropped."""
    text = _TAG.sub("", _BREAK.sub("\n", _DROP.sub(" ", source)))
    lines = (" ".join(entities.unescape(x).split()) for x in text.split("\n"))
    return "\n".join(x for x in lines if x)


def response(name: str, url: str | None, page: str | None, date: str = DATE) -> bytes:
    """A response record for a page that is at hand as url and html."""
    payload = (page or "").encode()
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload) + payload
    return build_record(
        [
            ("WARC-Type", "response"), ("WARC-Record-ID", record_id("response", name, url or "", digest(payload))), ("WARC-Date", date), ("WARC-Target-URI", url or ""),
            ("WARC-Payload-Digest", digest(payload)), ("WARC-Block-Digest", digest(block)), ("Content-Type", "application/http; msgtype=response"),
        ],
        block,
    )


def derive(data: bytes | None) -> list[tuple[str, str, str, str, str, bytes]]:
    """(type, record id, refers-to, target URI, payload digest of the source, record) of each derivative of a response."""
    if data is None:
        return []
    fault, headers, payload, status, http = "", [], b"", "", []
    try:
        headers, block, _ = parse_record(data)
        if (first(headers, "WARC-Type") or "") != "response":
            return []
        stated = first(headers, "WARC-Block-Digest")
        if stated and stated.startswith("sha1:") and stated != digest(block):
            raise ValueError("block digest differs")
        status, http, payload = split_http(block)
        stated = first(headers, "WARC-Payload-Digest")
        if stated and stated.startswith("sha1:") and stated != digest(payload):
            raise ValueError("payload digest differs")
    except ValueError as e:
        fault = str(e)
    source = first(headers, "WARC-Record-ID") or record_id("damaged", digest(data))
    uri, date = first(headers, "WARC-Target-URI") or "", first(headers, "WARC-Date") or DATE
    payload_digest = first(headers, "WARC-Payload-Digest") or (digest(payload) if not fault else "")
    charset = re.search(r"charset=([\w-]+)", first(http, "Content-Type") or "")
    try:
        page = payload.decode(charset[1] if charset else "utf-8", "replace")
    except LookupError:
        page = payload.decode("utf-8", "replace")
    links = [("WARC-Refers-To", source), ("WARC-Refers-To-Target-URI", uri), ("WARC-Refers-To-Date", date)]

    def record(kind: str, mime: str, block: bytes) -> tuple[str, str, str, str, str, bytes]:
        own = record_id(kind, source)
        head = [("WARC-Type", kind), ("WARC-Record-ID", own), ("WARC-Date", date), ("WARC-Target-URI", uri), *links, ("WARC-Block-Digest", digest(block)), ("Content-Type", mime)]
        return kind, own, source, uri, payload_digest, build_record(head, block)

    fields = [("source-payload-digest", payload_digest), ("source-block-digest", first(headers, "WARC-Block-Digest") or ""), ("source-length", str(len(payload)))]
    if fault:
        return [record("metadata", "application/warc-fields", _fields([*fields, ("fault", fault)]))]
    title, lang = _TITLE.search(page), _LANG.search(page)
    text = plain_text(page)
    fields += [("http-status", status), *((f"http-{k.lower()}", v) for k, v in http)]
    fields += [("title", " ".join(entities.unescape(title[1]).split()) if title else ""), ("lang", lang[1] if lang else ""), ("text-length", str(len(text)))]
    return [record("metadata", "application/warc-fields", _fields(fields)), record("conversion", "text/plain; charset=utf-8", text.encode())]


def _fields(pairs: list[tuple[str, str]]) -> bytes:
    return "".join(f"{k}: {v}\r\n" for k, v in pairs).encode()


def responses(pages: DataFrame, id_col: str = "page_id") -> DataFrame:
    """pages with a response record in the binary column `warc`."""

    @F.pandas_udf("binary")
    def make(names: pd.Series, urls: pd.Series, sources: pd.Series) -> pd.Series:
        return pd.Series([response(n, u, s) for n, u, s in zip(names, urls, sources)], dtype=object)

    return pages.withColumn("warc", make(F.coalesce(F.col(id_col).cast("string"), F.lit("")), "url", "html"))


DERIVED = "array<struct<record_type:string,record_id:string,refers_to:string,target_uri:string,payload_digest:string,record:binary>>"


def derivatives(records: DataFrame, col: str = "warc") -> DataFrame:
    """A row per derivative record, beside the other columns of records (those with the same names give way)."""
    names = ["record_type", "record_id", "refers_to", "target_uri", "payload_digest", "record"]

    @F.pandas_udf(DERIVED)
    def make(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for data in parts:
            yield pd.Series([[dict(zip(names, d)) for d in derive(x)] for x in data], dtype=object)

    kept = [c for c in records.columns if c not in (*names, col, "_made")]
    return records.select(*kept, F.explode(make(F.col(col))).alias("_made")).select(*kept, "_made.*")


def split_file(data: bytes) -> Iterator[bytes]:
    """The records of a WARC file, plain or compressed, in one gzip member or many; one record is held at a time."""
    if data[:2] != b"\x1f\x8b":
        at = 0
        while at < len(data):
            _, _, after = parse_record(data, at)
            yield data[at:after]
            at = after
        return
    held = bytearray()
    for part in inflated(data):
        held += part
        while (size := whole_record(held)) is not None:
            yield bytes(held[:size])
            del held[:size]
    if held.strip():
        yield bytes(held)


def inflated(data: bytes) -> Iterator[bytes]:
    """The content of all gzip members of data, about READ_BYTES at a time."""
    view = rest = memoryview(data)
    while len(rest):
        member, fed = zlib.decompressobj(wbits=31), b""
        while not member.eof:
            if not len(fed) and not len(rest):
                yield member.flush()
                if not member.eof:
                    raise ValueError("a gzip member is cut off")
                break
            if not len(fed):
                fed, rest = rest[:READ_BYTES], rest[READ_BYTES:]
            yield member.decompress(fed, READ_BYTES)
            fed = member.unconsumed_tail
        rest = view[len(view) - len(rest) - len(member.unused_data) :]


def whole_record(held: bytearray) -> int | None:
    """Bytes of the record that held begins with, None while it isn't complete."""
    end = held.find(b"\r\n\r\n", 0, HEADER_BYTES)
    if end < 0:
        return None
    length = re.search(rb"\r\ncontent-length:[ \t]*([0-9]+)", bytes(held[:end]), re.I)
    size = end + 4 + (int(length[1]) if length else 0) + 4
    return size if len(held) >= size else None


def read_warc(spark: SparkSession, path: str, batch: int = 256) -> DataFrame:
    """(path, warc): a row per record of all files under path."""

    def cut(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for k in range(part.num_rows):
                name, records = part.column(0).slice(k, 1).to_pylist()[0], split_file(part.column(1)[k].as_py())
                while group := list(islice(records, batch)):
                    yield pa.RecordBatch.from_arrays([pa.array([name] * len(group), pa.string()), pa.array(group, pa.binary())], ["path", "warc"])

    return spark.read.format("binaryFile").load(path).select("path", "content").mapInArrow(cut, "path string, warc binary")


def write_warc(records: DataFrame, path: str, col: str = "record", parts: int | None = None) -> None:
    """.warc.gz files under path: a gzip member a record, and behind each an empty member, which readers pass over.

    The empty member is the line end of Spark's text writer, so no task holds more than a batch of records. Null
    records are left out; `parts`, if given, is the number of files.
    """

    @F.pandas_udf("binary")
    def member(data: pd.Series) -> pd.Series:
        return pd.Series([gzip.compress(x, mtime=0) for x in data], dtype=object)

    rows = records.where(F.col(col).isNotNull()).select(member(F.col(col)).cast("string").alias("value"))
    rows = rows if parts is None else rows.repartition(parts)
    rows.write.option("encoding", "ISO-8859-1").option("lineSep", EMPTY_MEMBER.decode("latin-1")).text(path)


def read_written(spark: SparkSession, path: str) -> DataFrame:
    """(warc) of files made by write_warc(); Spark splits them at the empty members, so large files are read in parallel."""

    @F.pandas_udf("binary")
    def plain(data: pd.Series) -> pd.Series:
        return pd.Series([gzip.decompress(x) for x in data], dtype=object)

    lines = spark.read.option("encoding", "ISO-8859-1").option("lineSep", EMPTY_MEMBER.decode("latin-1")).text(path)
    return lines.select(plain(F.col("value").cast("binary")).alias("warc"))
