"""The given Parquet tables, and the item views that rules run on."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rulegrove.functions.text import tokens

NOUNS = ("anvil", "bolt", "gear", "gizmo", "plate", "ring", "rod", "widget")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def items(spark: SparkSession, folder: str) -> DataFrame:
    """Catalogue items: item_id, title, tokens, brand, line, price, size, type (coarse), fine_type."""
    p = table(spark, folder, "part")
    title = F.lower(F.concat("p_type", F.lit(" "), "p_name", F.lit(" "), F.replace("p_brand", F.lit("#"), F.lit(" ")), F.lit(" size "), F.col("p_size").cast("string")))
    return p.select(
        F.col("p_partkey").cast("long").alias("item_id"), title.alias("title"), tokens(title).alias("tokens"), F.col("p_brand").alias("brand"), F.col("p_type").alias("line"),
        F.col("p_retailprice").alias("price"), F.col("p_size").alias("size"), F.split("p_name", " ")[1].alias("type"), F.col("p_name").alias("fine_type"),
        F.create_map(F.lit("brand"), "p_brand", F.lit("line"), "p_type").alias("attrs"), F.create_map(F.lit("price"), "p_retailprice", F.lit("size"), F.col("p_size").cast("double")).alias("nums"),
    )


def next_noun(type_: Column) -> Column:
    """The noun after this one in alphabetical order, the first after the last."""
    nouns = F.array(*map(F.lit, NOUNS))
    return F.element_at(nouns, (F.array_position(nouns, type_) % len(NOUNS) + 1).cast("int"))


def noisy_items(spark: SparkSession, folder: str, modulus: int = 10) -> DataFrame:
    """Items with a label that is the next noun where item_id % modulus is 3."""
    v = items(spark, folder)
    return v.withColumn("label", F.when(F.col("item_id") % modulus == 3, next_noun(F.col("type"))).otherwise(F.col("type")))


def listings(spark: SparkSession, folder: str) -> DataFrame:
    """Offers of items by vendors: order line, vendor, arrival, price, and the item."""
    l = table(spark, folder, "lineitem").select(F.col("l_orderkey").alias("order_id"), F.col("l_linenumber").alias("line_no"), F.col("l_partkey").alias("item_id"), F.col("l_suppkey").alias("vendor"), F.col("l_shipdate").alias("arrived"), F.col("l_extendedprice").alias("offer"))
    return l.join(items(spark, folder), "item_id")


def docs(spark: SparkSession, folder: str) -> DataFrame:
    """Documents as items: item_id, title (lower case, one line), tokens, lang, source."""
    d = table(spark, folder, "documents")
    title = F.lower(F.replace("text", F.lit("\n"), F.lit(" ")))
    return d.select(F.col("doc_id").cast("long").alias("item_id"), title.alias("title"), tokens(title).alias("tokens"), "lang", "source")


def feed(spark: SparkSession, folder: str) -> DataFrame:
    """Events with a proper timestamp and the number in their JSON."""
    e = table(spark, folder, "events")
    return e.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"))


# The same views for DuckDB; a query's SQL starts with "with" and those it needs.
ITEMS_SQL = """items as (select p_partkey as item_id, lower(p_type || ' ' || p_name || ' ' || replace(p_brand, '#', ' ') || ' size ' || p_size) as title, p_brand as brand, p_type as line,
  p_retailprice as price, p_size as size, split_part(p_name, ' ', 2) as type, p_name as fine_type,
  regexp_extract_all(lower(p_type || ' ' || p_name || ' ' || replace(p_brand, '#', ' ') || ' size ' || p_size), '[\\p{L}\\p{N}]+', 0) as tokens from part)"""
DOCS_SQL = """docs as (select doc_id as item_id, lower(replace(text, chr(10), ' ')) as title, lang, source, regexp_extract_all(lower(replace(text, chr(10), ' ')), '[\\p{L}\\p{N}]+', 0) as tokens from documents)"""
NOUN_LIST_SQL = "['" + "', '".join(NOUNS) + "']"
NOISY_SQL = f"noisy as (select *, case when item_id % 10 = 3 then {NOUN_LIST_SQL}[list_position({NOUN_LIST_SQL}, type) % 8 + 1] else type end as label from items)"
LISTINGS_SQL = "listings as (select l_orderkey as order_id, l_linenumber as line_no, l_suppkey as vendor, l_shipdate as arrived, l_extendedprice as offer, items.* from lineitem join items on l_partkey = item_id)"
