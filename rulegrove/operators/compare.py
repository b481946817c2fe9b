"""Comparing two results row by row, in both directions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def both_ways(name: str, left: DataFrame, right: DataFrame) -> DataFrame:
    """One row: how many rows each side has, and how many of each the other lacks (counting repeats). Empty sides give zeros."""
    count = lambda df, n: df.select(F.lit(n).alias("_side"), *left.columns)
    each = count(left, 1).union(count(right, -1)).groupBy(*left.columns).agg(F.count_if(F.col("_side") == 1).alias("l"), F.count_if(F.col("_side") == -1).alias("r"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return each.agg(total("l").alias("n_left"), total("r").alias("n_right"), total(F.greatest(F.col("l") - F.col("r"), F.lit(0))).alias("only_left"), total(F.greatest(F.col("r") - F.col("l"), F.lit(0))).alias("only_right")).select(F.lit(name).alias("compared"), "*")
