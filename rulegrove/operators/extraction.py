"""Information extraction rules, mention cleaning, and curation of a knowledge base."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulegrove.operators.rules import small


#: Words before a phrase that a context pattern sees.
CONTEXT = 8


def approximate_dictionary(items: DataFrame, dictionary: DataFrame, n_words: int, most_edits: int, before: str) -> DataFrame:
    """(item_id, value, surface, start): phrases of n words within an edit distance of a dictionary entry, after a context pattern.

    The context pattern sees the CONTEXT words before the phrase. Candidates meet entries by length and are compared then.
    """
    span = lambda at: F.struct(at.alias("start"), F.array_join(F.slice("tokens", at + 1, n_words), " ").alias("surface"), F.array_join(F.slice("tokens", F.greatest(at - CONTEXT, F.lit(0)) + 1, F.least(at, F.lit(CONTEXT))), " ").alias("left"))
    spans = items.select("item_id", F.explode(F.transform(F.sequence(F.lit(0), F.greatest(F.size("tokens") - n_words, F.lit(0))), span)).alias("x")).select("item_id", "x.*")
    spans = spans.where(F.col("left").rlike(before)).withColumn("length", F.explode(F.sequence(F.length("surface") - most_edits, F.length("surface") + most_edits)))
    entries = dictionary.select("value", F.length("value").alias("length"))
    hits = spans.join(small(entries), "length").where(F.levenshtein("surface", "value") <= most_edits)
    return hits.select("item_id", "value", "surface", "start")


def normalize(values: DataFrame, column: str, variants: DataFrame) -> DataFrame:
    """The column with variants (variant, canonical) replaced; unknown values stay."""
    return values.join(small(variants), values[column] == variants["variant"], "left").withColumn(column, F.coalesce("canonical", column)).drop("variant", "canonical")


def extract_fields(docs: DataFrame, patterns: Sequence[tuple[str, str]]) -> DataFrame:
    """(item_id, field, value) of every match of each field's pattern in `text`."""
    def named(field: str, pattern: str):
        return F.transform(F.regexp_extract_all("text", F.lit(f"({pattern})"), F.lit(1)), lambda v: F.struct(F.lit(field).alias("field"), v.alias("value")))

    found = F.array(*[named(f, p) for f, p in patterns])
    return docs.select("item_id", F.explode(F.flatten(found)).alias("x")).select("item_id", "x.field", "x.value")


# ---- mentions ----


def mentions(docs: DataFrame, dictionary: DataFrame, most_words: int) -> DataFrame:
    """(item_id, start, n, surface, entity): phrases of a document's tokens that a dictionary (surface, entity) has."""
    # phrases are made inside the row, so no row carries the tokens beside each of its phrases
    spans = lambda n: F.when(F.size("tokens") >= n, F.transform(F.sequence(F.lit(0), F.size("tokens") - n), lambda at: F.struct(at.alias("start"), F.lit(n).alias("n"), F.array_join(F.slice("tokens", at + 1, n), " ").alias("surface")))).otherwise(F.array())
    phrases = docs.select("item_id", F.explode(F.concat(*map(spans, range(1, most_words + 1)))).alias("x")).select("item_id", "x.*")
    return phrases.join(small(dictionary), "surface").select("item_id", "start", "n", "surface", "entity")


def drop_contained(found: DataFrame) -> DataFrame:
    """Mentions that no longer mention of their document covers."""
    a, b = found.alias("a"), found.select(F.col("item_id").alias("i"), F.col("start").alias("s"), F.col("n").alias("m")).alias("b")
    inside = (F.col("a.item_id") == F.col("b.i")) & (F.col("b.s") <= F.col("a.start")) & (F.col("b.s") + F.col("b.m") >= F.col("a.start") + F.col("a.n")) & (F.col("b.m") > F.col("a.n"))
    return a.join(b, inside, "left_anti")


def drop_listed(found: DataFrame, words: Sequence[str]) -> DataFrame:
    return found.where(~F.col("surface").isin(list(words)))


def drop_straddling(found: DataFrame, docs: DataFrame) -> DataFrame:
    """Mentions that stand whole in one sentence: `spaced` has sentence ends as tokens of their own."""
    whole = F.contains(F.concat(F.lit(" "), F.col("spaced"), F.lit(" ")), F.concat(F.lit(" "), F.col("surface"), F.lit(" ")))
    return found.join(docs.select("item_id", "spaced"), "item_id").where(whole).select(*found.columns)


def editorial(found: DataFrame, edits: DataFrame) -> DataFrame:
    """Mentions after edits (surface, new_entity, banned): some get another entity, some go."""
    return found.join(small(edits), "surface", "left").where("banned is null or not banned").withColumn("entity", F.coalesce("new_entity", "entity")).select(*found.columns)


# ---- knowledge base ----


def replay(edges: DataFrame, removed: DataFrame, added: DataFrame) -> DataFrame:
    """Taxonomy edges (parent, child) after curation rules, which are applied anew whenever the edges were rebuilt."""
    return edges.select("parent", "child").join(removed, ["parent", "child"], "left_anti").union(added.select("parent", "child")).distinct()


def induced_types(items: DataFrame, key: str, least: int) -> DataFrame:
    """(key, types): types seen with a value often enough."""
    return items.groupBy(key, "type").agg(F.count("*").alias("n")).where(F.col("n") >= least).groupBy(key).agg(F.array_join(F.sort_array(F.collect_set("type")), ",").alias("types"))
