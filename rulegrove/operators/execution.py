"""Running many rules over many items: the naive ways, a rule index, a gram index, a data index, a partitioned grid.

All give (item_id, rule_id). Sequence rules are (rule_id, words); regex rules are
(rule_id, pattern). The indexes only choose candidates; each is verified.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order, grams
from rulegrove.operators.language import mandatory, parse_pattern
from rulegrove.operators.rules import small


def naive(items: DataFrame, rules: DataFrame) -> DataFrame:
    """Every rule on every item: the baseline, a nested loop."""
    return items.select("item_id", "title").join(small(rules.select("rule_id", "pattern")), F.expr("title rlike pattern")).select("item_id", "rule_id")


def unrolled(items: DataFrame, rules: Sequence[tuple[str, str]]) -> DataFrame:
    """Every rule on every item, with patterns compiled once as literals; for small sets."""
    hits = F.array(*[F.when(F.col("title").rlike(p), F.lit(r)) for r, p in rules])
    return items.select("item_id", F.explode(F.array_compact(hits)).alias("rule_id"))


def anchors(rules: DataFrame, items: DataFrame) -> DataFrame:
    """(rule_id, words, anchor): the word of each rule that the fewest items hold."""
    frequency = items.select(F.explode(F.array_distinct("tokens")).alias("word")).groupBy("word").agg(F.count("*").alias("df"))
    words = rules.select("rule_id", "words", F.explode(F.array_distinct("words")).alias("word")).join(frequency, "word", "left")
    return words.groupBy("rule_id", "words").agg(F.min_by("word", F.struct(F.coalesce("df", F.lit(0)), "word")).alias("anchor"))


def candidates(items: DataFrame, anchored: DataFrame) -> DataFrame:
    """Items beside the rules whose anchor they hold."""
    probes = items.select("item_id", "tokens", F.explode(F.array_distinct("tokens")).alias("anchor"))
    return probes.join(small(anchored), "anchor")


def by_rule_index(items: DataFrame, rules: DataFrame) -> DataFrame:
    """Rules found by anchor word, then verified in order."""
    return candidates(items, anchors(rules, items)).where(contains_in_order(F.col("tokens"), F.col("words"))).select("item_id", "rule_id")


def by_gram_index(items: DataFrame, rules: Sequence[tuple[str, str]]) -> DataFrame:
    """Regex rules found by three-character grams of a literal that every match must hold; rules without one run on all items."""
    spark = items.sparkSession
    found, residual = [], []
    for rule_id, pattern in rules:
        literals = mandatory(parse_pattern(pattern))
        if literals and min(map(len, literals)) >= 3:
            found += [(rule_id, pattern, x[:3]) for x in sorted(literals)]
        else:
            residual.append((rule_id, pattern))
    out = None
    if found:
        index = spark.createDataFrame(found, "rule_id string, pattern string, gram string")
        probes = items.select("item_id", "title", F.explode(grams(F.col("title"))).alias("gram"))
        out = probes.join(small(index), "gram").where(F.expr("title rlike pattern")).select("item_id", "rule_id").distinct()
    if residual:
        rest = unrolled(items, residual)
        out = rest if out is None else out.union(rest)
    return out if out is not None else items.select("item_id", F.lit("").alias("rule_id")).limit(0)


class DataIndex:
    """Postings of words over items, written once and read by every trial of a rule that is being written.

    `postings` has (bucket, word, item_id, places), a folder for each bucket of
    words and sorted by word inside, so a trial reads the buckets of its words and
    of these the row groups that hold them. `words` has (word, df). Places are
    kept, so order is verified without the titles.
    """

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder
        self.n_buckets = int(folder.rpartition("-")[2])

    @classmethod
    def write(cls, items: DataFrame, folder: str, buckets: int = 16) -> DataIndex:
        """A word's bucket is also dealt out by item, so that a word in a third of all items is not one task."""
        out = f"{folder}/index-{buckets}"
        places = items.select("item_id", F.posexplode("tokens").alias("place", "word")).groupBy("word", "item_id").agg(F.sort_array(F.collect_list("place")).alias("places"))
        rows = places.withColumn("bucket", cls.bucket_of(F.col("word"), buckets))
        rows.repartition("bucket", F.pmod(F.xxhash64("item_id"), F.lit(8))).sortWithinPartitions("bucket", "word", "item_id").write.partitionBy("bucket").parquet(f"{out}/postings")
        spark = items.sparkSession
        spark.read.parquet(f"{out}/postings").groupBy("word").agg(F.count("*").alias("df")).repartition(1).sortWithinPartitions("word").write.parquet(f"{out}/words")
        return cls(spark, out)

    @staticmethod
    def bucket_of(word: Column, buckets: int) -> Column:
        return F.pmod(F.xxhash64(word), F.lit(buckets)).cast("int")

    def postings(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/postings")

    def words(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/words")

    def read(self, words: Sequence[str]) -> DataFrame:
        """Postings of stated words: their buckets are literals of the filter, so others are not opened."""
        wanted = sorted(set(words))
        rows = self.spark.createDataFrame([(w,) for w in wanted], "word string").select(self.bucket_of(F.col("word"), self.n_buckets)).distinct().collect()
        return self.postings().where(F.col("bucket").isin([r[0] for r in rows]) & F.col("word").isin(wanted))

    def rarest(self, words: Sequence[str]) -> str | None:
        """The word that the fewest items hold; None if one stands in no item."""
        df = {r["word"]: r["df"] for r in self.words().where(F.col("word").isin(list(words))).collect()}
        return min(words, key=lambda w: (df[w], w)) if all(w in df for w in words) else None

    def try_words(self, words: Sequence[str]) -> DataFrame:
        """Items with the words in order: those of the rarest word's postings that the others' places allow."""
        if not words or (rare := self.rarest(words)) is None:
            return self.postings().select("item_id").where("false")
        rows = self.read(words).select("word", "item_id", "places")
        likely = rows.where(F.col("word") == rare).select("item_id")
        met = rows.join(likely, "item_id", "left_semi").groupBy("item_id").agg(F.map_from_entries(F.collect_list(F.struct("word", "places"))).alias("at"))
        return met.where(in_order(F.array(*map(F.lit, words)), F.col("at"))).select("item_id")


def in_order(words: Column, at: Column) -> Column:
    """Whether places (word -> sorted places) allow the words in this order: each takes the first place behind the one before."""
    step = lambda last, w: F.when(last.isNull(), last).otherwise(F.array_min(F.filter(F.try_element_at(at, w), lambda p: p > last)))
    return F.aggregate(words, F.lit(-1), step).isNotNull()


def by_data_index(index: DataIndex, rules: DataFrame) -> DataFrame:
    """Items found in the postings of each rule's rarest word, then verified by the places of its other words."""
    words = rules.select("rule_id", "words", F.explode(F.array_distinct("words")).alias("word")).join(index.words(), "word", "left")
    held = words.groupBy("rule_id", "words").agg(F.min_by("word", F.struct("df", "word")).alias("rare"), F.count_if(F.col("df").isNull()).alias("unknown")).where("unknown = 0").drop("unknown")
    postings = index.postings().select("word", "item_id", "places")
    likely = postings.select(F.col("word").alias("rare"), "item_id").join(small(held), "rare").select("rule_id", "words", "item_id", F.explode(F.array_distinct("words")).alias("word"))
    met = likely.join(postings, ["word", "item_id"]).groupBy("rule_id", "item_id").agg(F.first("words").alias("words"), F.map_from_entries(F.collect_list(F.struct("word", "places"))).alias("at"))
    return met.where(in_order(F.col("words"), F.col("at"))).select("item_id", "rule_id")


def in_grid(items: DataFrame, rules: DataFrame, salts: int = 4) -> DataFrame:
    """For rules too many to travel: both sides are dealt by anchor and a salt, the rules repeated for each salt."""
    anchored = anchors(rules, items).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    probes = items.select("item_id", "tokens", F.explode(F.array_distinct("tokens")).alias("anchor")).withColumn("salt", F.pmod(F.xxhash64("item_id"), F.lit(salts)).cast("int"))
    return probes.join(anchored.hint("shuffle_hash"), ["anchor", "salt"]).where(contains_in_order(F.col("tokens"), F.col("words"))).select("item_id", "rule_id")
