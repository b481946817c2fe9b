"""WARC derivatives (operator 1): responses become linked metadata and plain-text conversion records.

A response is a WARC record as bytes: named fields, then the HTTP message. It is
read as it stands, and two records are made of it: a conversion with the page's
visible text and a metadata record. Both refer to the response by its own
WARC-Record-ID, carry its target URI and date, and have digests of their own
blocks. The metadata record keeps every named field of the source, its HTTP
status and header lines, the payload's digest, and what the page says of itself.
Digests that the source states are checked, not trusted. Record ids are UUIDs
derived from the source's, so a task that runs again makes the same ones.

`read_responses` reads WARC files (plain, or a gzip member for each record),
`responses` frames rows of (page_id, url, html) as records, `write_warc` writes
derived records as WARC files.

A null page is an empty payload and gives an empty conversion; a null URL is the
empty URI; a null page_id is carried on and the record id comes from URI and
payload. Control characters in a URL are percent-encoded, so they end no field.
Bytes that are no record, or break off, give both derivatives with status
"broken" and what could be read. Pages of any length, and any markup, are read in
linear time. Repeated rows give repeated records. No rows in, no rows out. Other
columns are not read.
"""

from __future__ import annotations

import base64
import gzip
import re
import uuid
import zlib
from collections.abc import Iterator
from hashlib import sha1

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks
from .html_text import read_page

DATE = "1970-01-01T00:00:00Z"  # the pages carry no date of capture
NAMESPACE = uuid.uuid5(uuid.NAMESPACE_URL, "urn:records")
CONTROL = re.compile(r"[\x00-\x20\x7f]")
CHARSET = re.compile(r"charset\s*=\s*[\"']?([\w.:-]+)", re.IGNORECASE)


def digest(raw: bytes) -> str:
    return "sha1:" + base64.b32encode(sha1(raw).digest()).decode()


def urn(*parts) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, '|'.join(map(str, parts)))}>"


def encoded(fields: list[tuple[str, str]], block: bytes) -> bytes:
    """A WARC 1.1 record; the fields end with its length."""
    head = "".join(f"{k}: {v}\r\n" for k, v in [*fields, ("Content-Length", str(len(block)))])
    return b"WARC/1.1\r\n" + head.encode() + b"\r\n" + block + b"\r\n\r\n"


def as_response(page_id: int | None, url: str | None, html: str | None) -> bytes:
    """A page as the response record that a crawler would have kept."""
    payload, uri = (html or "").encode(), CONTROL.sub(lambda m: f"%{ord(m[0]):02X}", url or "")
    message = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload) + payload
    fields = [
        ("WARC-Type", "response"), ("WARC-Record-ID", urn("response", page_id, uri, digest(payload))), ("WARC-Date", DATE), ("WARC-Target-URI", uri),
        ("WARC-Payload-Digest", digest(payload)), ("WARC-Block-Digest", digest(message)), ("Content-Type", "application/http; msgtype=response"),
    ]
    return encoded(fields, message)


# ---- reading ---------------------------------------------------------------


def header_lines(raw: bytes) -> list[tuple[str, str]]:
    """Named fields in order; a line that starts with white space goes on with the one before."""
    out: list[tuple[str, str]] = []
    for line in raw.decode("utf-8", "replace").splitlines():
        if line[:1] in (" ", "\t") and out:
            out[-1] = (out[-1][0], f"{out[-1][1]} {line.strip()}")
        elif ":" in line:
            name, _, value = line.partition(":")
            out.append((name.strip(), value.strip()))
    return out


def field(fields: list[tuple[str, str]], name: str, default: str = "") -> str:
    """The first field of a name, in any case."""
    return next((v for k, v in fields if k.lower() == name.lower()), default)


def parse_record(record: bytes) -> tuple[list[tuple[str, str]], bytes, bool]:
    """Named fields, block, and whether the record is whole."""
    head, gap, rest = record.partition(b"\r\n\r\n")
    version, _, lines = head.partition(b"\r\n")
    fields = header_lines(lines)
    size = field(fields, "Content-Length")
    whole = version.startswith(b"WARC/") and bool(gap) and size.isascii() and size.isdigit() and len(rest) >= int(size)
    return fields, rest[: int(size)] if whole else rest, whole


def split_records(data: bytes) -> Iterator[bytes]:
    """The records of a WARC file; gzip members are opened one after the other."""
    while data[:2] == b"\x1f\x8b":
        member = zlib.decompressobj(31)
        yield from split_records(member.decompress(data) + member.flush())
        data = member.unused_data
    at = data.find(b"WARC/")
    while at >= 0:
        end = data.find(b"\r\n\r\n", at)
        size = field(header_lines(data[at : end if end >= 0 else len(data)]), "Content-Length", "0")
        stop = end + 4 + int(size) if end >= 0 and size.isascii() and size.isdigit() else len(data)
        yield data[at:stop]
        at = data.find(b"WARC/", stop)


def read_responses(spark: SparkSession, path: str) -> DataFrame:
    """page_id (null) and record of every response in WARC files; a file is read by one task and must be under 2 GB, as Spark's binary reader has it."""

    def run(batches):
        for b in batches:
            for content in b.column(0).to_pylist():
                for record in split_records(content):
                    if field(parse_record(record)[0], "WARC-Type").lower() == "response":
                        yield pa.RecordBatch.from_pydict({"page_id": pa.array([None], pa.int64()), "record": pa.array([record], pa.binary())})

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, "page_id long, record binary")


def responses(pages: DataFrame) -> DataFrame:
    """page_id and a response record for rows of (page_id, url, html)."""

    def run(batches):
        for b in blocks(batches, column=2):
            yield pa.RecordBatch.from_pydict({"page_id": b.column(0), "record": pa.array([as_response(*row) for row in zip(*(c.to_pylist() for c in b.columns))], pa.binary())})

    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")).mapInArrow(run, "page_id long, record binary")


# ---- deriving --------------------------------------------------------------


def derive(page_id: int | None, record: bytes | None) -> list[dict]:
    """The conversion and the metadata record of a response record."""
    source, message, whole = parse_record(record or b"")
    http, gap, payload = message.partition(b"\r\n\r\n")
    status, _, lines = http.partition(b"\r\n")
    if not (gap and status.startswith(b"HTTP/")):
        status, lines, payload = b"", b"", message
    http_fields = header_lines(lines)
    charset = CHARSET.search(field(http_fields, "Content-Type"))
    try:
        html = payload.decode(charset[1] if charset else "utf-8", "replace")
    except LookupError:  # no such character set
        html = payload.decode("utf-8", "replace")
    uri, date, payload_digest = field(source, "WARC-Target-URI"), field(source, "WARC-Date", DATE), digest(payload)
    refers = field(source, "WARC-Record-ID") or urn("response", page_id, uri, payload_digest)
    stated = [(field(source, "WARC-Payload-Digest"), payload_digest), (field(source, "WARC-Block-Digest"), digest(message))]
    state = "broken" if not whole else "changed" if any(s.startswith("sha1:") and s != d for s, d in stated) else "whole"
    page = read_page(html)
    text = page.text()
    facts = [
        ("source-state", state), *(("source-" + k.lower(), v) for k, v in source), ("http-status", status.decode("utf-8", "replace")), *(("http-" + k.lower(), v) for k, v in http_fields),
        ("payload-digest", payload_digest), ("title", page.title), ("language", page.lang), ("links", str(page.links)), *sorted(("meta-" + k, v) for k, v in page.meta.items()), ("text-digest", digest(text.encode())),
    ]
    body = "".join(f"{CONTROL.sub('-', k)}: {' '.join(v.split())}\r\n" for k, v in facts)
    out = []
    for kind, content, block in (("conversion", "text/plain; charset=utf-8", text), ("metadata", "application/warc-fields", body)):
        raw = block.encode()
        out.append({
            "page_id": page_id, "record_type": kind, "record_id": urn(kind, refers), "refers_to": refers, "target_uri": uri, "warc_date": date, "content_type": content,
            "n_bytes": len(raw), "block_digest": digest(raw), "source_payload_digest": payload_digest, "source_state": state, "block": block,
        })
    return out


def warc_bytes(r: dict) -> bytes:
    """A derived record in WARC 1.1 form."""
    fields = [
        ("WARC-Type", r["record_type"]), ("WARC-Record-ID", r["record_id"]), ("WARC-Refers-To", r["refers_to"]), ("WARC-Refers-To-Target-URI", r["target_uri"]), ("WARC-Refers-To-Date", r["warc_date"]),
        ("WARC-Target-URI", r["target_uri"]), ("WARC-Date", r["warc_date"]), ("WARC-Block-Digest", r["block_digest"]), ("Content-Type", r["content_type"]),
    ]
    return encoded(fields, r["block"].encode())


SCHEMA = "page_id long, record_type string, record_id string, refers_to string, target_uri string, warc_date string, content_type string, n_bytes long, block_digest string, source_payload_digest string, source_state string, block string"
TYPES = pa.schema([(c.split()[0], pa.int64() if c.endswith("long") else pa.string()) for c in SCHEMA.split(", ")])


def derivatives(records: DataFrame) -> DataFrame:
    """Two records for every response record, see `derive`."""

    def run(batches):
        for b in blocks(batches):
            yield pa.RecordBatch.from_pylist([r for row in zip(*(c.to_pylist() for c in b.columns)) for r in derive(*row)], TYPES)

    return records.select(F.col("page_id").cast("long"), F.col("record").cast("binary")).mapInArrow(run, SCHEMA)


def write_warc(derived: DataFrame, folder: str) -> DataFrame:
    """Writes derived records as WARC files, a gzip member each, one file a task renamed into place; gives (name, n_records), one row a file."""
    names = [f.name for f in TYPES]

    def run(batches):
        name, attempt, n = f"part-{TaskContext.get().partitionId():06d}.warc.gz", uuid.uuid4().hex, 0
        store, top = fs.FileSystem.from_uri(folder)
        store.create_dir(top, recursive=True)
        with store.open_output_stream(f"{top}/.{name}.{attempt}", compression=None) as f:
            for b in blocks(batches, column=len(names) - 1):
                for r in b.to_pylist():
                    f.write(gzip.compress(warc_bytes(r), mtime=0))
                    n += 1
        if n:
            store.move(f"{top}/.{name}.{attempt}", f"{top}/{name}")
            yield pa.RecordBatch.from_pylist([{"name": name, "n_records": n}])
        else:
            store.delete_file(f"{top}/.{name}.{attempt}")

    return derived.select(*names).mapInArrow(run, "name string, n_records long")


def op1_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derivatives(responses(spark.read.parquet(f"{sf_dir}/pages.parquet")))


QUERIES = {"op1_warc_derivatives": op1_warc_derivatives}
ORACLES: dict[str, str] = {}
