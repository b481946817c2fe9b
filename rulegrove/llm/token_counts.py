"""Token counts (operator 6): pieces of each distinct pre-token are counted once, joined to documents' frequencies, and summed.

1. The distinct pre-tokens of all documents with their frequencies: counted
   within tasks first, then by one exchange.
2. Pieces of each are counted once, by merging; the table is written to the
   shared folder.
3. Each document's pre-token frequencies meet the table. Pre-tokens that are at
   least HOT_SHARE of all, and HOT_CHARS characters long at most, are joined
   inside the task that counts the frequencies; there can be 1 / HOT_SHARE of them
   at most, whatever the input. All others go to a shuffled join as (row,
   pre-token, frequency); each is too rare to be a hot key there.
4. Pieces times frequencies are summed by row.

No ids of any document are made at any time.

Null and empty texts have 0 tokens; a special string inside a text is one token;
a text of any length is counted whole, its frequencies held in one task. A null
doc_id stays null; repeated rows are rows of their own; an empty table gives an
empty result; other columns are not read.
"""

from __future__ import annotations

from collections import Counter

from rulegrove import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks, documents, keyed_texts, saved
from .bytelevel import byte_bpe

#: The share of all pre-tokens from which on one is joined inside tasks, and the longest of them: two million of 32 characters at most.
HOT_SHARE, HOT_CHARS = 1 / 2_000_000, 32
#: Distinct pre-tokens that a task counts before it hands its counts on.
HELD = 1_000_000
TABLE = "token string, n long, pieces int"
PARTIAL = "row long, doc_id long, n_bytes long, n_hot long, rare array<struct<token:string,n:long>>"
RARE = pa.list_(pa.struct([("token", pa.string()), ("n", pa.int64())]))


def frequencies(path: str, text: str) -> tuple[Counter, int]:
    """How often each pre-token stands in a text, and the number of special strings."""
    bpe = byte_bpe(path)
    parts = bpe.around_specials(text)
    if len(parts) == 1:
        return Counter(bpe.pre_tokens(text)), 0
    counts: Counter = Counter()
    for part in parts[::2]:
        counts.update(bpe.pre_tokens(part))
    return counts, len(parts) // 2


def distinct_pre_tokens(docs: DataFrame, path: str) -> DataFrame:
    """token, n of all texts."""

    def run(batches):
        counts: Counter = Counter()
        rows = lambda: pa.RecordBatch.from_pydict({"token": pa.array([*counts], pa.string()), "n": pa.array([*counts.values()], pa.int64())})
        for b in blocks(batches):
            for text in b.column(1).to_pylist():
                counts.update(frequencies(path, text)[0])
            if len(counts) > HELD:
                yield rows()
                counts = Counter()
        yield rows()

    return keyed_texts(docs).mapInArrow(run, "token string, n long").groupBy("token").agg(F.sum("n").alias("n"))


def piece_table(docs: DataFrame, path: str) -> DataFrame:
    """token, n, pieces: each distinct pre-token's pieces, counted once."""

    def run(batches):
        bpe = byte_bpe(path)
        for b in blocks(batches, column=0):
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(map(bpe.n_pieces, b.column(0).to_pylist()), pa.int32())], ["token", "n", "pieces"])

    return distinct_pre_tokens(docs, path).mapInArrow(run, TABLE)


def partial_counts(docs: DataFrame, path: str, hot: dict[str, int]) -> DataFrame:
    """A row for each document: what its hot pre-tokens and special strings come to, and the frequencies of the others."""

    def run(batches):
        row = TaskContext.get().partitionId() << 40
        for b in blocks(batches):
            sizes, sums, rare = [], [], []
            for text in b.column(1).to_pylist():
                counts, total = frequencies(path, text)
                rest = []
                for token, n in counts.items():
                    if (pieces := hot.get(token)) is None:
                        rest.append({"token": token, "n": n})
                    else:
                        total += n * pieces
                sizes.append(len(text.encode()))
                sums.append(total)
                rare.append(rest)
            yield pa.RecordBatch.from_pydict({"row": pa.array(range(row, row + b.num_rows), pa.int64()), "doc_id": b.column(0), "n_bytes": pa.array(sizes, pa.int64()), "n_hot": pa.array(sums, pa.int64()), "rare": pa.array(rare, RARE)})
            row += b.num_rows

    return keyed_texts(docs).mapInArrow(run, PARTIAL)


def token_counts(docs: DataFrame, tokenizer_path: str, limit: int = 1024, hot_share: float = HOT_SHARE) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every whole text."""
    table = saved(piece_table(docs, tokenizer_path))
    least = (table.agg(F.sum("n")).first()[0] or 0) * hot_share
    hot = table.where((F.length("token") <= HOT_CHARS) & (F.col("n") >= least)).select("token", "pieces").toArrow()
    # partial rows are written, so a row keeps its number whatever is computed again
    partial = saved(partial_counts(docs, tokenizer_path, dict(zip(*(c.to_pylist() for c in hot.columns)))))
    rare = partial.where("size(rare) > 0").select("row", F.explode("rare").alias("f")).select("row", "f.token", "f.n")
    sums = rare.hint("merge").join(table.select("token", "pieces"), "token").groupBy("row").agg(F.sum(F.col("n") * F.col("pieces")).alias("n_rare"))
    whole = partial.where("size(rare) = 0").select("doc_id", "n_bytes", F.col("n_hot").alias("n_tokens"))
    joined = partial.where("size(rare) > 0").select("row", "doc_id", "n_bytes", "n_hot").hint("merge").join(sums, "row").select("doc_id", "n_bytes", (F.col("n_hot") + F.col("n_rare")).alias("n_tokens"))
    return whole.union(joined).withColumn("over_limit", F.col("n_tokens") > limit)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES = {"op6_token_counts": op6_token_counts}
ORACLES: dict[str, str] = {}
