"""BPE encoding and decoding (operator 7) by forced-boundary splitting.

Texts are cut where no piece can cross: at special strings, between pre-tokens,
and inside these wherever two neighbouring bytes stand so inside no vocabulary
token. The fragments are encoded by themselves and their ids concatenated (see
bytelevel.py). Decoding joins the bytes of the ids and reads them as UTF-8 with
replacement.

Null and empty texts give no ids and an empty decoding; a special string inside
a text becomes its special id, as the library does by default, however many there
are; texts of any length are encoded whole, a run without any cut in time n log n.
A null doc_id stays null; repeated rows give repeated results; no rows in, no
rows out; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterable
from hashlib import sha256

from rulegrove import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from .base import documents, map_texts
from .bytelevel import byte_bpe, unit_encoder


class Codec:
    def __init__(self, path: str):
        self.encode = unit_encoder(path).encode
        bytes_of = byte_bpe(path).bytes_of
        self.table = [bytes_of.get(i, b"") for i in range(max(bytes_of) + 1)]
        self.decimal = [str(i) for i in range(len(self.table))]

    def decode(self, ids: Iterable[int]) -> str:
        return b"".join(map(self.table.__getitem__, ids)).decode("utf-8", "replace")

    def digest(self, text: str) -> tuple[int, str, str]:
        ids = self.encode(text)
        return len(ids), sha256(",".join(map(self.decimal.__getitem__, ids)).encode()).hexdigest(), sha256(self.decode(ids).encode()).hexdigest()


_codecs: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    if path not in _codecs:
        _codecs[path] = Codec(path)
    return _codecs[path]


def encode_texts(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id and the ids of every whole text."""
    return map_texts(docs, lambda: lambda texts: {"ids": [codec(tokenizer_path).encode(t).tolist() for t in texts]}, "ids array<long>")


def decode_ids(encoded: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id and text from doc_id and ids; null ids give the empty text."""
    from pyspark.sql import functions as F

    def run(batches):
        import pyarrow as pa

        c = codec(tokenizer_path)
        for b in batches:
            yield pa.RecordBatch.from_pydict({"doc_id": b.column(0), "text": pa.array([c.decode(x or []) for x in b.column(1).to_pylist()], pa.string())})

    return encoded.select(F.col("doc_id").cast("long"), F.col("ids").cast("array<long>")).mapInArrow(run, "doc_id long, text string")


def codec_digests(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for every whole text."""

    def each(texts: list[str]) -> dict[str, list]:
        c = codec(tokenizer_path)
        rows = [c.digest(t) for t in texts]
        return {k: [r[n] for r in rows] for n, k in enumerate(("n_tokens", "ids_sha256", "decoded_sha256"))}

    return map_texts(docs, lambda: each, "n_tokens long, ids_sha256 string, decoded_sha256 string")


def op7_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return codec_digests(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES = {"op7_bpe_codec": op7_bpe_codec}
ORACLES: dict[str, str] = {}
