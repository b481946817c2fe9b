"""Connected components of a table of links by alternating star contraction; every round is written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from .base import saved


#: Links that are no burden to one task, even if all have the same node: up to here joins are not made ready to be split, which takes exchanges.
ONE_TASK = 1_000_000
#: Files of a round for each ONE_TASK links.
LEAST_FILES = 8


def split_join(rows: DataFrame, summary: DataFrame, key: str) -> DataFrame:
    """Rows joined to an aggregate by its key. The aggregate is dealt out once more, as only a join of two bare exchanges lets adaptive execution split the rows of a hot key over tasks."""
    return rows.hint("merge").join(summary.repartition(F.xxhash64(key)), key)


def _contract(towards: DataFrame, large: bool, split: bool) -> DataFrame:
    """One star step over (u, v): the neighbours of u are linked to the smallest of them and u."""
    low = towards.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    out = split_join(towards, low, "u") if split else towards.hint("merge").join(low, "u")
    if large:
        return out.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    return out.select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u != v").distinct()


def _state(edges: DataFrame) -> Row:
    """n: the number of links; knots: nodes that keep them from being stars."""
    ends = edges.select(F.col("u").alias("x"), F.lit(1).alias("leaf"), F.lit(0).alias("root")).union(edges.select("v", F.lit(0), F.lit(1)))
    nodes = ends.groupBy("x").agg(F.sum("leaf").alias("leaf"), F.max("root").alias("root"))
    return nodes.agg(F.coalesce(F.sum("leaf"), F.lit(0)).alias("n"), F.count_if((F.col("leaf") > 1) | (F.col("leaf") > 0) & (F.col("root") > 0)).alias("knots")).first()


def components(links: DataFrame, a: str, b: str) -> DataFrame:
    """(node, root) for every node that has a link; the root is the smallest node of its component. Null ends make no link.

    Stops as soon as the links are stars: no node is a root and a leaf, and no leaf has two roots. Every round brings nodes nearer
    to their root, so it ends on any input. A round writes as many files as its links need, not as many as a shuffle has partitions.
    """
    edges = saved(links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u != v").distinct())
    while (state := _state(edges))["knots"]:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        split = state["n"] > ONE_TASK
        # what the first step gives is used twice by the second, which share its last exchange
        edges = saved(_contract(_contract(both, True, split), False, split).coalesce(LEAST_FILES + state["n"] * LEAST_FILES // ONE_TASK))
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
