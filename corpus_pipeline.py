"""The cleaning pipeline over documents: five stages, each on all that the one before it kept.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; between stages
the rows are written as Parquet and read again. All stages but the last return
the columns of documents; the last returns the codec's digests of what is left.

A null or empty text fails the quality rules and goes in the first stage. A row
with a null doc_id is judged like any other, but is a near copy of nothing. Rows
that repeat a doc_id become one in the second stage, where of equal classes the
smallest doc_id stays. Texts of any length go through whole. No documents, no
rows; no labels or no benchmark: quality by the prior weights, nothing to
decontaminate. Further columns of documents are carried along to the last stage.
"""

from __future__ import annotations

from rulegrove import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from rulegrove.llm.base import saved
from rulegrove.llm.bpe_codec import codec_digests
from rulegrove.llm.decontamination import drop_contaminated, read_items
from rulegrove.llm.line_quality import fit_chain, keep_good
from rulegrove.llm.near_dedup import drop_near_copies
from rulegrove.llm.pii import redact_documents


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return keep_good(docs, fit_chain(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies stays."""
    return drop_near_copies(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return drop_contaminated(docs, read_items(spark.read.parquet(f"{sf_dir}/benchmark.parquet"), docs))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in texts is replaced; n_chars follows."""
    return redact_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded texts."""
    return codec_digests(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality_rules", quality), ("near_dedup", near_copies), ("decontamination", decontaminate), ("pii", personal_data), ("bpe_codec", encode)]
#: No stage but the last could be said in SQL; tests hold the pipeline against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = saved(docs)
    return docs
