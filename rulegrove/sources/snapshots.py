"""Versions of a rule set as Parquet: one folder a version, written once."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_snapshot(rules: DataFrame, folder: str, version: int) -> None:
    """Writes a version. One that is there already is an error, so no version ever changes."""
    rules.write.mode("error").parquet(f"{folder}/version={version}")


def read_snapshot(spark: SparkSession, folder: str, version: int | None = None) -> DataFrame:
    """The rules of a version, or of the latest."""
    rows = spark.read.parquet(folder)
    if version is None:
        version = rows.agg(F.max("version")).first()[0]
    return rows.where(F.col("version") == version).drop("version")
