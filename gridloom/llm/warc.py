"""WARC derivatives: responses become linked metadata and plain-text conversion records.

Every response record gives one metadata record (JSON: the source's WARC and HTTP headers, title and
links) and one conversion record (text/plain, the page's visible text). Both name the response in
WARC-Refers-To, with its target URI, date and digests, so that a derivative can be followed back to
bytes. Record ids are derived from the source and the kind of record: a retried task writes the same
records again. Also here: a source that reads .warc / .warc.gz files and a sink that writes one
gzip member per record.

Defined results: a null page is an empty payload; a null url gives records without a target URI;
rows equal in id, url and page give equal records; texts are never cut; an empty table gives no records and no
files; line breaks in a header's value are written as a space.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import re
import uuid
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import SharedFiles, batch
from gridloom.llm.html_extraction import block_texts, parse

_SPACE_ID = uuid.uuid5(uuid.NAMESPACE_URL, "urn:gridloom:warc-records")
_LINK = re.compile(r"""<(a|img|link|script|iframe)\b(?:[^>"']|"[^"]*"|'[^']*')*?\b(?:href|src)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
_TITLE = re.compile(r"<title\b[^>]*>(.*?)</title\s*>", re.I | re.S)
_BREAK = re.compile(r"[\r\n]+")
VERSION = "WARC/1.1"
#: Bytes after which a task of the sink begins its next file.
FILE_BYTES = 64 << 20
CAPTURED = "2024-01-01T00:00:00Z"

RECORD = pa.schema(
    [("source_key", pa.int64()), ("warc_type", pa.string()), ("record_id", pa.string()), ("refers_to", pa.string()), ("target_uri", pa.string()), ("date", pa.string()), ("headers", pa.map_(pa.string(), pa.string())), ("block", pa.binary()), ("block_digest", pa.string()), ("payload_digest", pa.string())]
)
RECORD_DDL = "source_key long, warc_type string, record_id string, refers_to string, target_uri string, date string, headers map<string,string>, block binary, block_digest string, payload_digest string"


def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(*parts) -> str:
    return f"<urn:uuid:{uuid.uuid5(_SPACE_ID, json.dumps(parts))}>"


def _record(key, kind: str, rid: str, refers: dict | None, uri: str | None, content_type: str, block: bytes, payload: bytes | None = None, date: str = CAPTURED) -> dict:
    own = digest(block)
    headers = {"WARC-Type": kind, "WARC-Record-ID": rid, "WARC-Date": date, "Content-Type": content_type, "Content-Length": str(len(block)), "WARC-Block-Digest": own}
    if uri is not None:
        headers["WARC-Target-URI"] = uri
    if payload is not None:
        headers["WARC-Payload-Digest"] = digest(payload)
    if refers:
        headers |= refers
    return {"source_key": key, "warc_type": kind, "record_id": rid, "refers_to": headers.get("WARC-Refers-To"), "target_uri": uri, "date": date, "headers": list(headers.items()), "block": block, "block_digest": own, "payload_digest": headers.get("WARC-Payload-Digest")}


def response_of(key, uri: str | None, html: str | None) -> dict:
    payload = (html or "").encode("utf-8", "surrogatepass")
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    rid = record_id("response", key, uri, digest(payload))
    return _record(key, "response", rid, None, uri, "application/http; msgtype=response", head + payload, payload)


def split_http(block: bytes) -> tuple[str, dict, bytes]:
    """Status line, headers and body of an HTTP message; a block without a header is all body."""
    head, sep, body = block.partition(b"\r\n\r\n")
    if not sep or not head.startswith(b"HTTP/"):
        return "", {}, block
    lines = head.decode("latin-1").split("\r\n")
    return lines[0], {k.strip(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}, body


def plain_text(html: str) -> str:
    """All visible text: the title's line, then the blocks of the body in page order."""
    root = parse(html)
    stack = [root]
    while stack:  # the title stands for itself; other parts of the head have no text
        node = stack.pop()
        node.children = [c for c in node.children if isinstance(c, str) or c.tag not in ("title", "textarea")]
        stack += [c for c in node.children if not isinstance(c, str)]
    title = _TITLE.search(html)
    lines = [" ".join(unescape(title[1]).split())] if title else []
    return "\n".join(x for x in [*lines, *block_texts(root)] if x)


def derive(source: dict) -> tuple[dict, dict]:
    """(metadata record, conversion record) of a response record."""
    status, http, body = split_http(source["block"])
    html = body.decode("utf-8", "replace")
    own = dict(source["headers"])
    refers = {"WARC-Refers-To": source["record_id"], "WARC-Refers-To-Date": source["date"]}
    if source["target_uri"] is not None:
        refers["WARC-Refers-To-Target-URI"] = source["target_uri"]
    links = [{"path": m[1].lower(), "url": unescape(m[2] or m[3] or m[4] or "")} for m in _LINK.finditer(html)]
    title = _TITLE.search(html)
    envelope = {
        "Envelope": {
            "WARC-Header-Metadata": own,
            "Payload-Metadata": {
                "Actual-Content-Type": "application/http; msgtype=response", "Block-Digest": source["block_digest"], "Payload-Digest": source["payload_digest"],
                "HTTP-Response-Metadata": {"Response-Line": status, "Headers": http, "Entity-Length": len(body), "HTML-Metadata": {"Title": " ".join(unescape(title[1]).split()) if title else None, "Links": links}},
            },
        }
    }
    block = json.dumps(envelope, ensure_ascii=False, sort_keys=True).encode("utf-8", "replace")
    key, uri = source["source_key"], source["target_uri"]
    meta = _record(key, "metadata", record_id("metadata", source["record_id"]), refers, uri, "application/json", block, date=source["date"])
    carried = refers | ({"WARC-Source-Payload-Digest": source["payload_digest"]} if source["payload_digest"] else {})
    conv = _record(key, "conversion", record_id("conversion", source["record_id"]), carried, uri, "text/plain; charset=utf-8", plain_text(html).encode("utf-8", "replace"), date=source["date"])
    return meta, conv


def _rows(rows: list[dict]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, schema=RECORD)


def responses(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Response records of a table of pages."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                yield _rows([response_of(*x) for x in zip(*(c.to_pylist() for c in part.columns), strict=True)])

    return pages.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{url_col}`").cast("string"), F.col(f"`{html_col}`").cast("string")).mapInArrow(run, RECORD_DDL)


def derivatives(records: DataFrame) -> DataFrame:
    """Metadata and conversion records of the response records among ``records``."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                found = [r for x in b.slice(at, 256).to_pylist() for r in derive(x)]
                if found:
                    yield _rows(found)

    return records.where("warc_type = 'response'").select(*RECORD.names).mapInArrow(run, RECORD_DDL)


def to_bytes(record: dict) -> bytes:
    head = "".join(f"{k}: {_BREAK.sub(' ', v)}\r\n" for k, v in record["headers"])
    return f"{VERSION}\r\n{head}\r\n".encode() + record["block"] + b"\r\n\r\n"


def from_bytes(data: bytes):
    """Records of an unpacked WARC file, one after the other."""
    at = 0
    while True:
        start = data.find(b"WARC/", at)
        if start < 0:
            return
        stop = data.index(b"\r\n\r\n", start)
        lines = data[start:stop].decode("utf-8", "replace").split("\r\n")[1:]
        headers = {k.strip(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        size = int(headers.get("Content-Length", "0"))
        block = data[stop + 4 : stop + 4 + size]
        at = stop + 4 + size
        yield {
            "source_key": None, "warc_type": headers.get("WARC-Type"), "record_id": headers.get("WARC-Record-ID"), "refers_to": headers.get("WARC-Refers-To"), "target_uri": headers.get("WARC-Target-URI"), "date": headers.get("WARC-Date"),
            "headers": list(headers.items()), "block": block, "block_digest": headers.get("WARC-Block-Digest"), "payload_digest": headers.get("WARC-Payload-Digest"),
        }


def write_warc(records: DataFrame, uri: str) -> DataFrame:
    """Writes .warc.gz files, a gzip member per record, a new one after FILE_BYTES; returns (file, records)."""
    schema = pa.schema([("file", pa.string()), ("records", pa.int64())])

    def run(batches):
        from pyspark import TaskContext

        files, part, number, out, size = SharedFiles(uri), TaskContext.get().partitionId(), 0, [], 0

        def put():
            name = f"part-{part:06d}-{number:05d}.warc.gz"
            files.put(name, b"".join(out))
            return batch(schema, file=[name], records=[len(out)])

        for b in batches:
            for at in range(0, b.num_rows, 256):
                for x in b.slice(at, 256).to_pylist():
                    out.append(gzip.compress(to_bytes(x), mtime=0))
                    size += len(out[-1])
                    if size >= FILE_BYTES:
                        yield put()
                        number, out, size = number + 1, [], 0
        if out:
            yield put()

    return records.select(*RECORD.names).mapInArrow(run, "file string, records long")


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """Records of .warc and .warc.gz files in any store Spark reads."""

    def run(batches):
        for b in batches:
            for data in b.column(0).to_pylist():
                rows = list(from_bytes(gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data))
                for at in range(0, len(rows), 256):
                    yield _rows(rows[at : at + 256])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, RECORD_DDL)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per page: its three records' ids, lengths and digests, through the record tables."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("response_id", pa.string()), ("metadata_id", pa.string()), ("conversion_id", pa.string()), ("metadata_refers_to", pa.string()), ("conversion_refers_to", pa.string()), ("payload_digest", pa.string()), ("response_digest", pa.string()), ("metadata_digest", pa.string()), ("conversion_digest", pa.string()), ("metadata_length", pa.int64()), ("conversion_length", pa.int64())])

    def run(batches):
        for b in batches:
            rows = []
            for source in b.to_pylist():
                meta, conv = derive(source)
                rows.append({
                    "page_id": source["source_key"], "url": source["target_uri"], "response_id": source["record_id"], "metadata_id": meta["record_id"], "conversion_id": conv["record_id"],
                    "metadata_refers_to": meta["refers_to"], "conversion_refers_to": conv["refers_to"], "payload_digest": source["payload_digest"], "response_digest": source["block_digest"],
                    "metadata_digest": meta["block_digest"], "conversion_digest": conv["block_digest"], "metadata_length": len(meta["block"]), "conversion_length": len(conv["block"]),
                })
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema=schema)

    ddl = ", ".join(f"{f.name} {'long' if f.type == pa.int64() else 'string'}" for f in schema)
    return responses(pages).mapInArrow(run, ddl)
