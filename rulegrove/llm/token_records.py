"""Token-ID output (operator 4): length-delimited binary records with masked checksums and a separate offset index.

A record file is a run of frames: length (uint64), masked CRC-32C of those eight
bytes (uint32), payload, masked CRC-32C of the payload (uint32), all little-endian.
A payload is the document id (int64), a byte with the width of an id in bytes
(128 more if the document id is null), and the ids. Beside each file stands an
index of (document id, offset of the frame, number of ids) as int64, so that
reads in any order need no scan.

Documents are range-partitioned by doc_id and sorted, so the files in order hold
ids in ascending doc_id order (nulls first, ties by text). A file is written
under a name of its attempt and then renamed, so a task that runs again only
replaces a file by the same one. The manifest, one row a file, is all that the
driver sees.

Null and empty texts become the end id alone; repeated rows become repeated
records; an empty table becomes no records.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
from rulegrove import _tokenizer_assets
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks, documents, keyed_texts, shared_folder
from .crc32c import crc32c_many, masked
from .wordlevel import word_bpe

NULL_ID = 128
READ_BYTES = 1 << 22
INDEX = np.dtype([("doc_id", "<i8"), ("offset", "<i8"), ("n_tokens", "<i8")])
MANIFEST = "shard long, name string, n_records long, n_tokens long"


def frames(payloads: list[bytes]) -> list[bytes]:
    heads = [len(p).to_bytes(8, "little") for p in payloads]
    head_sums, body_sums = (masked(crc32c_many(x)).astype("<u4") for x in (heads, payloads))
    return [h + a.tobytes() + p + b.tobytes() for h, a, p, b in zip(heads, head_sums, payloads, body_sums)]


def payload(doc_id: int | None, ids: bytes, width: int) -> bytes:
    return (doc_id or 0).to_bytes(8, "little", signed=True) + bytes([width + NULL_ID * (doc_id is None)]) + ids


def unpack(body: bytes) -> tuple[int | None, np.ndarray]:
    width = body[8] % NULL_ID
    ids = np.frombuffer(body, "<u2" if width == 2 else "<u4", offset=9)
    return None if body[8] >= NULL_ID else int.from_bytes(body[:8], "little", signed=True), ids


def read_frames(folder: str, name: str) -> Iterator[list[bytes]]:
    """Payloads of a file, some at a time; a wrong checksum or a file that breaks off raises ValueError."""
    store, top = fs.FileSystem.from_uri(folder)
    with store.open_input_stream(f"{top}/{name}") as f:
        rest = b""
        while True:
            got = f.read(READ_BYTES)
            rest += got
            heads, bodies, sums, at = [], [], [], 0
            while len(rest) - at >= 12:
                n = int.from_bytes(rest[at : at + 8], "little")
                if len(rest) - at < n + 16:
                    break
                heads.append(rest[at : at + 8])
                bodies.append(rest[at + 12 : at + 12 + n])
                sums.append(rest[at + 8 : at + 12] + rest[at + 12 + n : at + 16 + n])
                at += n + 16
            if bodies:
                kept = np.frombuffer(b"".join(sums), "<u4").reshape(-1, 2)
                if (masked(crc32c_many(heads)) != kept[:, 0]).any() or (masked(crc32c_many(bodies)) != kept[:, 1]).any():
                    raise ValueError(f"a checksum in {name} is wrong")
                yield bodies
            rest = rest[at:]
            if not got:
                if rest:
                    raise ValueError(f"{name} breaks off")
                return


def read_at(folder: str, name: str, offset: int) -> tuple[int | None, np.ndarray]:
    """The record whose frame starts at the offset, as a shuffled reader gets it."""
    store, top = fs.FileSystem.from_uri(folder)
    with store.open_input_file(f"{top}/{name}") as f:
        head = f.read_at(12, offset)
        whole = len(head) == 12 and masked(crc32c_many([head[:8]]))[0] == int.from_bytes(head[8:], "little")
        n = int.from_bytes(head[:8], "little") if whole else 0
        body = f.read_at(n + 4, offset + 12) if whole else b""
    if len(body) != n + 4 or masked(crc32c_many([body[:n]]))[0] != int.from_bytes(body[n:], "little"):
        raise ValueError(f"a checksum in {name} at {offset} is wrong")
    return unpack(body[:n])


def read_index(folder: str, name: str) -> np.ndarray:
    store, top = fs.FileSystem.from_uri(folder)
    with store.open_input_stream(f"{top}/{name}.idx") as f:
        return np.frombuffer(f.read(), INDEX)


def write_records(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int) -> DataFrame:
    """Writes the files and gives the manifest; its rows are small, one a file."""

    def run(batches):
        bpe = word_bpe(tokenizer_path)
        width = 2 if bpe.code == "H" else 4
        end = end_id.to_bytes(width, "little")
        shard = TaskContext.get().partitionId()
        name, attempt = f"shard-{shard:06d}.rec", uuid.uuid4().hex
        store, top = fs.FileSystem.from_uri(folder)
        store.create_dir(top, recursive=True)
        offset = records = tokens = 0
        with store.open_output_stream(f"{top}/.{name}.{attempt}") as f, store.open_output_stream(f"{top}/.{name}.idx.{attempt}") as index:
            for block in blocks(batches):
                keys = block.column(0).to_pylist()
                packed = [bpe.packed(t) + end for t in block.column(1).to_pylist()]
                out = frames([payload(k, p, width) for k, p in zip(keys, packed)])
                entry = np.zeros(len(out), INDEX)
                entry["doc_id"] = [k or 0 for k in keys]
                entry["n_tokens"] = [len(p) // width for p in packed]
                sizes = np.fromiter(map(len, out), np.int64, len(out))
                entry["offset"] = offset + np.cumsum(sizes) - sizes
                f.write(b"".join(out))
                index.write(entry.tobytes())
                offset, records, tokens = offset + int(sizes.sum()), records + len(out), tokens + int(entry["n_tokens"].sum())
        if records:
            store.move(f"{top}/.{name}.{attempt}", f"{top}/{name}")
            store.move(f"{top}/.{name}.idx.{attempt}", f"{top}/{name}.idx")
            yield pa.RecordBatch.from_pylist([{"shard": shard, "name": name, "n_records": records, "n_tokens": tokens}])
        else:
            store.delete_file(f"{top}/.{name}.{attempt}")
            store.delete_file(f"{top}/.{name}.idx.{attempt}")

    return keyed_texts(docs).repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(run, MANIFEST)


def read_records(spark: SparkSession, folder: str, manifest: list) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 from the files of a manifest (one small row a file)."""
    start, rows = 0, []
    for m in sorted(manifest, key=lambda m: m["shard"]):
        rows.append((m["name"], start))
        start += m["n_tokens"]

    def run(batches):
        for b in batches:
            for name, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                for bodies in read_frames(folder, name):
                    got = [unpack(x) for x in bodies]
                    sizes = np.fromiter((len(ids) for _, ids in got), np.int64, len(got))
                    begin = base + np.cumsum(sizes) - sizes
                    base += int(sizes.sum())
                    sums = [zlib.crc32(ids.astype("<u4").tobytes()) for _, ids in got]
                    yield pa.RecordBatch.from_pydict({"doc_id": pa.array([k for k, _ in got], pa.int64()), "start": begin, "n_tokens": sizes, "ids_crc32": pa.array(sums, pa.int64())})

    named = spark.createDataFrame(rows, "name string, start long")
    if len(rows) > 1:
        named = named.repartition(len(rows), F.monotonically_increasing_id())
    return named.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op4_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_folder(spark)
    manifest = write_records(documents(spark, sf_dir), folder, _tokenizer_assets.path("word_bpe_49k.json"), 2).collect()
    return read_records(spark, folder, manifest)


QUERIES = {"op4_token_records": op4_token_records}
ORACLES: dict[str, str] = {}
