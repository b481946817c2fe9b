"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.operators.rules import small


def as_of(left: DataFrame, at: str, right: DataFrame, since: str, values: list[str], keys: list[str] | None = None) -> DataFrame:
    """Each left row with the values of the latest right row (by key) that is not later: one union and a running last.

    Without keys the right side becomes ranges; they travel if a count shows that they are few.
    """
    if not keys:
        w = Window.orderBy(since)
        ranges = right.select(F.col(since).alias("_from"), F.lead(since).over(w).alias("_to"), *values)
        return left.join(small(ranges), (F.col(at) >= F.col("_from")) & (F.col("_to").isNull() | (F.col(at) < F.col("_to"))), "left").drop("_from", "_to")
    own = [c for c in left.columns if c not in keys]
    rows = left.select(*keys, F.col(at).alias("_at"), F.lit(1).alias("_side"), F.struct(*own).alias("_row"), *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values])
    rules = right.select(*keys, F.col(since).alias("_at"), F.lit(0).alias("_side"), F.lit(None).cast(rows.schema["_row"].dataType).alias("_row"), *values)
    w = Window.partitionBy(*keys).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return rules.unionByName(rows).select("*", *[F.last(v, True).over(w).alias(f"_{v}") for v in values]).where("_side = 1").select(*keys, "_row.*", *[F.col(f"_{v}").alias(v) for v in values])


def range_join(left: DataFrame, value: str, ranges: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Left rows with the ranges low <= value < high that hold them: an equi-join on buckets of the given width, then the exact test."""
    bucket = lambda c: F.floor(F.col(c) / width)
    spread = ranges.withColumn("_bucket", F.explode(F.sequence(bucket(low), bucket(high))))
    return left.withColumn("_bucket", bucket(value)).join(spread, "_bucket").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_bucket")


def salted_join(large: DataFrame, other: DataFrame, key: str, salts: int) -> DataFrame:
    """An equi-join whose hot keys are dealt over `salts` parts; the other side is repeated for each."""
    a = large.withColumn("_salt", (F.rand(11) * salts).cast("int"))
    b = other.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "_salt"]).drop("_salt")
