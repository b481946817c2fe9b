"""Rule kinds as DataFrame operators: each takes items (item_id, title, tokens, attrs, nums, ...) and gives long rows."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulegrove.functions.text import any_of, contains_in_order

#: Rules and dictionary rows that may travel to every task; beyond it joins shuffle.
MOST_BROADCAST_ROWS = 500_000


def small(df: DataFrame, most: int = MOST_BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint if the rows, counted up to the bound, are within it; beyond it the join shuffles."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def regex_touches(items: DataFrame, rules: Sequence[tuple[str, str, str]]) -> DataFrame:
    """(item_id, rule_id, type) for (rule_id, pattern, type) rules whose pattern a title holds, in any case. Patterns are literals of the plan."""
    hits = [F.when(F.lower("title").rlike(p), F.struct(F.lit(r).alias("rule_id"), F.lit(t).alias("type"))) for r, p, t in rules]
    return items.select("item_id", F.explode(F.array_compact(F.array(*hits))).alias("hit")).select("item_id", "hit.*")


def has_attribute(items: DataFrame, rules: Sequence[tuple[str, str, str]]) -> DataFrame:
    hits = [F.when(F.map_contains_key("attrs", k), F.struct(F.lit(r).alias("rule_id"), F.lit(t).alias("type"))) for r, k, t in rules]
    return items.select("item_id", F.explode(F.array_compact(F.array(*hits))).alias("hit")).select("item_id", "hit.*")


def sequence_touches(items: DataFrame, rules: Sequence[tuple[str, Sequence[str], str]]) -> DataFrame:
    hits = [F.when(contains_in_order(F.col("tokens"), F.array(*map(F.lit, w))), F.struct(F.lit(r).alias("rule_id"), F.lit(t).alias("type"))) for r, w, t in rules]
    return items.select("item_id", F.explode(F.array_compact(F.array(*hits))).alias("hit")).select("item_id", "hit.*")


def dictionary_touches(items: DataFrame, rules: Sequence[tuple[str, Sequence[str], Sequence[str]]]) -> DataFrame:
    """Any word of a dictionary gives each of several types."""
    hits = [F.when(any_of(F.col("tokens"), words), F.struct(F.lit(r).alias("rule_id"), F.array(*map(F.lit, types)).alias("types"))) for r, words, types in rules]
    return items.select("item_id", F.explode(F.array_compact(F.array(*hits))).alias("hit")).select("item_id", "hit.rule_id", F.explode("hit.types").alias("type"))


def conditional_touches(items: DataFrame, rules: Sequence[tuple[str, str, str, str]]) -> DataFrame:
    """(rule_id, pattern, SQL condition, type): the condition, being cheaper, comes first."""
    hits = [F.when(F.expr(c) & F.lower("title").rlike(p), F.struct(F.lit(r).alias("rule_id"), F.lit(t).alias("type"))) for r, p, c, t in rules]
    return items.select("item_id", F.explode(F.array_compact(F.array(*hits))).alias("hit")).select("item_id", "hit.*")


def udf_touches(items: DataFrame, rule_id: str, test: Callable[[str], bool], type_: str) -> DataFrame:
    """An analyst's predicate on the title, run over Arrow batches."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("boolean")
    def holds(titles):
        return titles.map(lambda t: bool(t is not None and test(t))).astype(bool)

    return items.where(holds("title")).select("item_id", F.lit(rule_id).alias("rule_id"), F.lit(type_).alias("type"))


def limit_by_value(predictions: DataFrame, items: DataFrame, limits: DataFrame) -> DataFrame:
    """Predictions that no limit (key, value, types) on an attribute of the item forbids."""
    values = items.select("item_id", F.explode("attrs").alias("key", "value"))
    allowed = values.join(small(limits), ["key", "value"]).groupBy("item_id").agg(F.collect_list("types").alias("limits"))
    return predictions.join(allowed, "item_id", "left").where(F.coalesce(F.forall("limits", lambda x: F.array_contains(x, F.col("type"))), F.lit(True))).select(*predictions.columns)


def without_types(predictions: DataFrame, killed: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """Predictions left after some types are killed, and the items that go to manual work."""
    bad = F.col("type").isin(list(killed))
    return predictions.where(~bad), predictions.where(bad).select("item_id").distinct()


def limit_by_mention(items: DataFrame, knowledge: DataFrame) -> DataFrame:
    """(item_id, types) that all mentions of known words in a title allow together; knowledge is (word, types)."""
    words = items.select("item_id", F.explode(F.array_distinct("tokens")).alias("word"))
    lists = words.join(small(knowledge), "word").groupBy("item_id").agg(F.collect_list("types").alias("lists"))
    return lists.select("item_id", F.sort_array(F.aggregate(F.slice("lists", 2, F.size("lists")), F.get("lists", 0), lambda a, b: F.array_intersect(a, b))).alias("types"))


def weigh(predictions: DataFrame, factors: DataFrame) -> DataFrame:
    """Weights of predictions times the factors of vote rules (classifier, type, factor)."""
    return predictions.join(small(factors), ["classifier", "type"], "left").withColumn("weight", F.col("weight") * F.coalesce("factor", F.lit(1.0))).select(*predictions.columns)


def white_then_black(white: DataFrame, black: DataFrame) -> DataFrame:
    """Types that a whitelist rule gives and no blacklist rule takes: sets, so the order inside either group is of no matter."""
    return white.join(black.select("item_id", "type").distinct(), ["item_id", "type"], "left_anti").groupBy("item_id", "type").agg(F.sort_array(F.collect_set("rule_id")).alias("rule_ids"))


def last_writer(touches: DataFrame, position: Column) -> DataFrame:
    """What order-dependent execution would give: the type of the last rule that touches an item."""
    return touches.groupBy("item_id").agg(F.max_by("type", position).alias("type"))
