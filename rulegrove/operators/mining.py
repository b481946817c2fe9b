"""Rules from labelled titles: frequent token sequences of each type, their rules and confidence.

The type is a grouping key throughout, and equal titles of a type are one row
with a count. Sequences grow by one token a level; a title's row for a sequence
keeps what follows its earliest match, so a longer sequence is the earliest next
token there. Candidates are pruned by joining the frequent sequences of the level
before, first without their first token, then without their last. Those of each
level are written, so that a plan holds no level twice.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order, sub_sequences, tokens
from rulegrove.operators.rules import small
from rulegrove.sources.storage import written


def prepare(items: DataFrame, stop: Sequence[str] = (), drop: str = "") -> DataFrame:
    """(item_id, tokens) of titles in lower case without listed characters and words; order and repeats stay."""
    text = F.translate(F.lower("title"), drop, "") if drop else F.lower("title")
    words = tokens(text)
    return items.select("item_id", (F.filter(words, lambda w: ~w.isin(list(stop))) if stop else words).alias("tokens"))


def spread(df: DataFrame) -> DataFrame:
    """Rows dealt to as many tasks as a shuffle has: a title has few bytes but many sub-sequences, and by bytes all titles would be one task's. Not by a key, as Spark drops a deal by the key that rows are grouped by."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def equal_titles(labelled: DataFrame, label: str = "type") -> DataFrame:
    """(title, type, tokens, n): equal titles of a type as one, with their number; written once."""
    same = spread(labelled.groupBy(F.col(label).alias("type"), "tokens").agg(F.count("*").alias("n")))
    return written(same.select(F.monotonically_increasing_id().alias("title"), "type", "tokens", "n"))


def mine(labelled: DataFrame, label: str = "type", support: float = 0.001, most: int = 4) -> DataFrame:
    """(type, seq, n, support) of all sequences of 1..`most` tokens whose support in their type is at least `support`."""
    return mine_titles(equal_titles(labelled, label), support, most)


def mine_titles(titles: DataFrame, support: float = 0.001, most: int = 4) -> DataFrame:
    """The same from equal titles."""
    sizes = titles.groupBy("type").agg(F.sum("n").alias("size"))
    count = lambda rows: written(rows.groupBy("type", "seq").agg(F.sum("n").alias("n")).join(sizes, "type").where(F.col("n") >= F.col("size") * support))
    frequent = count(titles.select("type", "n", F.explode(F.array_distinct("tokens")).alias("token")).select("type", "n", F.array("token").alias("seq")))
    out = frequent
    if most > 1:
        # titles without tokens that are in no frequent sequence; more of them are equal then
        single = frequent.select("type", F.get("seq", F.lit(0)).alias("token"))
        words = titles.select("title", "type", "n", F.posexplode("tokens").alias("at", "token")).join(small(single), ["type", "token"], "left_semi")
        kept = words.groupBy("title", "type", "n").agg(F.sort_array(F.collect_list(F.struct("at", "token")))["token"].alias("tokens"))
        rows = written(spread(kept.groupBy("type", "tokens").agg(F.sum("n").alias("n")))).select("type", "n", F.array().cast("array<string>").alias("seq"), F.col("tokens").alias("rest"))
        rows = _grown(rows).select("type", "n", F.array("token").alias("seq"), "rest")
    for level in range(2, most + 1):
        rows = _longer(rows, small(frequent.select("type", "seq")), level)
        frequent = count(rows)
        out = out.unionByName(frequent)
    return out.select("type", "seq", "n", F.round(F.col("n") / F.col("size"), 9).alias("support"))


def _grown(rows: DataFrame) -> DataFrame:
    """A row for each distinct next token, with the rest behind its first place."""
    next_ = rows.select("type", "n", "seq", "rest", F.explode(F.array_distinct("rest")).alias("token"))
    return next_.withColumn("rest", F.slice("rest", F.array_position("rest", F.col("token")).cast("int") + 1, F.size("rest")))


def _longer(rows: DataFrame, known: DataFrame, level: int) -> DataFrame:
    """Rows of the candidates of a level: both their parts without one end token are known. The two joins name their keys alike, so one broadcast serves both."""
    if level > 2:
        rows = rows.join(known, ["type", "seq"], "left_semi")
    grown = _grown(rows).withColumnRenamed("seq", "head").withColumn("seq", F.concat(F.slice("head", 2, F.size("head")), F.array("token"))).join(known, ["type", "seq"], "left_semi")
    return grown.select("type", "n", F.concat("head", F.array("token")).alias("seq"), "rest")


def mine_by_enumeration(labelled: DataFrame, label: str = "type", support: float = 0.001, least: int = 1, most: int = 4) -> DataFrame:
    """The same for short titles by listing every sub-sequence of each."""
    titles = labelled.select(F.col(label).alias("type"), "tokens")
    sizes = titles.groupBy("type").agg(F.count("*").alias("size"))
    rows = titles.select("type", F.explode(sub_sequences(F.col("tokens"), least, most)).alias("seq")).groupBy("type", "seq").agg(F.count("*").alias("n"))
    return rows.join(sizes, "type").where(F.col("n") >= F.col("size") * support).select("type", "seq", "n", F.round(F.col("n") / F.col("size"), 9).alias("support"))


def mine_prefixspan(labelled: DataFrame, type_: str, label: str = "type", support: float = 0.001, most: int = 4) -> DataFrame:
    """The library's prefix projection for one type, as a cross-check."""
    from pyspark.ml.fpm import PrefixSpan

    rows = labelled.where(F.col(label) == type_).select(F.transform("tokens", lambda t: F.array(t)).alias("sequence"))
    found = PrefixSpan(minSupport=support, maxPatternLength=most).findFrequentSequentialPatterns(rows)
    return found.select(F.flatten("sequence").alias("seq"), F.col("freq").alias("n"))


def maximal_only(mined: DataFrame) -> DataFrame:
    """Sequences that no longer frequent sequence of their type contains; the longer ones meet them by their one-shorter parts."""
    shorter = mined.where("size(seq) > 1").select("type", "seq", F.explode(F.sequence(F.lit(1), F.size("seq"))).alias("cut"))
    shorter = shorter.select("type", F.concat(F.slice("seq", 1, F.col("cut") - 1), F.slice("seq", F.col("cut") + 1, F.size("seq"))).alias("seq")).distinct()
    return mined.join(shorter, ["type", "seq"], "left_anti")


def rule_id() -> Column:
    """The id of a mined rule, from its type and seq."""
    return F.concat_ws(">", F.concat(F.lit("m:"), "type"), F.array_join("seq", ".*"))


def to_rules(mined: DataFrame, least: int = 2, most: int = 4) -> DataFrame:
    return mined.where(F.size("seq").between(least, most)).select(rule_id().alias("rule_id"), "type", "seq", "n", "support")


def confidence(rules: DataFrame, weights: Sequence[float] = (0.3, 0.2, 0.5), scale: str = "max", name: Column | None = None, extra: Column | None = None) -> DataFrame:
    """Rules with conf: the type's whole name in the rule, its share of name tokens there, and its support (over the type's largest, or raw)."""
    words = F.split(name if name is not None else F.col("type"), " ")
    joined = F.concat(F.lit(" "), F.array_join("seq", " "), F.lit(" "))
    whole = F.contains(joined, F.concat(F.lit(" "), F.array_join(words, " "), F.lit(" "))).cast("double")
    share = F.size(F.array_intersect(words, "seq")) / F.size(F.array_distinct(words))
    top = rules.groupBy("type").agg(F.max("support").alias("top"))
    value = F.col("support") / F.col("top") if scale == "max" else F.col("support")
    conf = weights[0] * whole + weights[1] * share + weights[2] * value
    return rules.join(top, "type").withColumn("conf", F.round(conf + extra if extra is not None else conf, 9)).drop("top")


def coverage(rules: DataFrame, titles: DataFrame, label: str = "type") -> DataFrame:
    """(type, rule_id, item_id): titles of its type that a rule touches; rules meet titles by their first word, equal titles once."""
    own = titles.select("item_id", F.col(label).alias("type"), "tokens")
    probes = own.select("type", "tokens").distinct().select("type", "tokens", F.explode(F.array_distinct("tokens")).alias("head"))
    found = probes.join(rules.select("rule_id", "type", "seq", F.get("seq", F.lit(0)).alias("head")), ["type", "head"]).where(contains_in_order(F.col("tokens"), F.col("seq")))
    return each_title(own, found, ["type", "tokens"], "rule_id").select("type", "rule_id", "item_id")


def each_title(titles: DataFrame, found: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """What is found for the keys of titles, once, given to every title with these keys."""
    lists = found.groupBy(*keys).agg(F.collect_list(value).alias(value))
    return titles.join(lists, list(keys)).withColumn(value, F.explode(value))
