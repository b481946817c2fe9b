"""Shared helpers: bounded blocks of texts from Arrow batches, shared storage, session-safe checkpoints."""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one Python step holds at a time; one longer text makes a block of its own.
BLOCK_BYTES = 1 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def keyed_texts(docs: DataFrame) -> DataFrame:
    """doc_id and text alone, so that further columns of any name do no harm; a null text is the empty text."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def blocks(batches: Iterable[pa.RecordBatch], size: int = BLOCK_BYTES, column: int = 1) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with at most `size` bytes of text, or one row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = pc.cumulative_sum(pc.cast(pc.fill_null(pc.binary_length(batch.column(column)), 0), pa.int64())).to_numpy(zero_copy_only=False)
        start = base = 0
        while start < batch.num_rows:
            stop = max(start + 1, int(ends.searchsorted(base + size, "right")))
            yield batch.slice(start, stop - start)
            start, base = stop, int(ends[stop - 1])


def map_texts(docs: DataFrame, make: Callable[[], Callable[[list[str]], dict[str, list]]], schema: str) -> DataFrame:
    """doc_id and what the function that `make` returns gives for lists of whole texts; `schema` names its columns after doc_id."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = make()
        for block in blocks(batches):
            yield pa.RecordBatch.from_pydict({"doc_id": block.column(0), **{k: pa.array(v) for k, v in each(block.column(1).to_pylist()).items()}})

    return keyed_texts(docs).mapInArrow(run, f"doc_id long, {schema}")


def shared_folder(spark: SparkSession) -> str:
    """A new folder under the one that spark.checkpoint.dir names. Unset, it is on this machine if Spark runs in one process there, as in tests, and an error on a cluster, whose machines would each write their own."""
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not top:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        top = "file:///tmp/checkpoints"
    return f"{top}/{uuid.uuid4().hex}"


def saved(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read again: cuts lineage, and a lost executor loses nothing of it."""
    spark = df.sparkSession
    path = shared_folder(spark)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
