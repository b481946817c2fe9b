"""Entity matching rules: equalities block, gram similarity decides; rule sets; prefix filter without a block key."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulegrove.functions.text import grams, jaccard
from rulegrove.operators.gram_blocks import signed, similar
from rulegrove.sources.storage import written

#: Words of 64 bits in the bitmap of a record's grams.
WORDS = 8


@dataclass(frozen=True)
class MatchRule:
    """All `equal` columns agree, and the 3-gram similarity of `text` is at least `least`; `negate` takes pairs away."""

    rule_id: str
    equal: tuple[str, ...]
    text: str = ""
    least: float = 0.0
    negate: bool = False


def match(records: DataFrame, rule: MatchRule) -> DataFrame:
    """(id_a, id_b, rule_id) of record pairs, the smaller id first; records have id. Pairs meet by the equal columns, and a text by a rare gram too."""
    if rule.text:
        pairs = match_by_prefix(records, rule.text, rule.least, rule.equal).select("id_a", "id_b")
    else:
        base = records.select("id", *rule.equal)
        pairs = base.alias("a").join(base.alias("b"), [F.col(f"a.{c}") == F.col(f"b.{c}") for c in rule.equal]).where("a.id < b.id").select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b"))
    return pairs.withColumn("rule_id", F.lit(rule.rule_id))


def match_any(records: DataFrame, rules: Sequence[MatchRule]) -> DataFrame:
    """Pairs that some rule matches and no negative rule takes: sets, so rule order is of no matter."""
    pairs = [(r, match(records, r)) for r in rules]
    yes = [p for r, p in pairs if not r.negate]
    out = yes[0]
    for p in yes[1:]:
        out = out.union(p)
    out = out.groupBy("id_a", "id_b").agg(F.array_join(F.sort_array(F.collect_set("rule_id")), ",").alias("rule_ids"))
    for r, p in pairs:
        if r.negate:
            out = out.join(p.select("id_a", "id_b"), ["id_a", "id_b"], "left_anti")
    return out


def match_by_prefix(records: DataFrame, text: str, least: float, equal: Sequence[str] = ()) -> DataFrame:
    """(id_a, id_b, similarity) of all pairs that agree in `equal` and have 3-gram similarity of at least `least` (over 0), exact.

    Grams are ordered from rare to common inside each block of `equal`; two sets that
    similar share a gram among each one's first |g| - ceil(least * |g|) + 1. So a large
    block, or no block at all, makes no pair of records that share common grams only.
    Where they meet, bitmaps of their grams bound how many only one of them has, so
    that few pairs but similar ones are exchanged with their grams. Records with equal
    texts meet others as one; their pairs are listed at the end. With no block at all,
    `gram_blocks` takes the same steps inside tasks: bitmaps, prefixes, whole sets.
    """
    known = records.where(F.col(text).isNotNull() & F.col("id").isNotNull())
    if not equal:
        signs = signed(known, F.lower(text))
        same = signs.select("id", "digest")
        members = written(same.join(same.groupBy("digest").agg(F.min("id").alias("rep")), "digest").select("id", "rep"))
        alike = similar(signs.join(members.where("id = rep").select("id"), "id", "left_semi"), known, members, F.lower(text), least)
        return alike.select("id_a", "id_b", F.round(F.col("both") / F.col("n"), 9).alias("similarity")).where(F.col("similarity") >= least).union(_copies(members))
    known = known.dropna(subset=list(equal))
    class_ = [*equal, F.sha2(F.lower(text), 256).alias("digest")]
    same = known.select("id", *class_)
    members = written(same.join(same.groupBy(*equal, "digest").agg(F.min("id").alias("rep")), [*equal, "digest"]).select("id", "rep"))
    base = known.join(members.where("id = rep").select("id"), "id", "left_semi").select("id", *equal, grams(F.lower(text)).alias("g"))
    long = base.select("id", *equal, F.explode("g").alias("gram"))
    frequency = long.groupBy(*equal, "gram").agg(F.count("*").alias("df")).where("df > 1")
    bit = F.pmod(F.xxhash64("gram"), F.lit(64 * WORDS)).cast("int")
    bits = [F.coalesce(F.bit_or(F.when(F.floor(bit / 64) == k, F.call_function("shiftleft", F.lit(1).cast("long"), bit % 64))), F.lit(0).cast("long")).alias(f"b{k}") for k in range(WORDS)]
    ordered = long.join(frequency, [*equal, "gram"]).groupBy("id", *equal).agg(F.sort_array(F.collect_list(F.struct("df", "gram"))).alias("o"), *bits)
    # a gram that only one record has can't be shared; it takes a place in the prefix, but needs no row
    n, rare = F.size("g"), F.size("g") - F.size("o")
    maps = [f"b{k}" for k in range(WORDS)]
    prefix = base.join(ordered, ["id", *equal]).select("id", *equal, *maps, n.alias("n"), F.explode(F.slice("o", 1, F.greatest(n - F.ceil(least * n - 1e-9).cast("int") + 1 - rare, F.lit(0)))).alias("p")).select("id", *equal, *maps, "n", "p.gram")
    pairs = prefix.alias("a").join(prefix.alias("b"), [F.col(f"a.{c}") == F.col(f"b.{c}") for c in [*equal, "gram"]]).where("a.id < b.id").where(F.least("a.n", "b.n") >= F.greatest("a.n", "b.n") * least - 1e-9)
    # a bit that only one bitmap has stands for a gram that only one record has; the slack is wider than the rounding of similarities
    apart = sum((F.bit_count(F.col(f"a.{c}").bitwiseXOR(F.col(f"b.{c}"))) for c in maps), F.lit(0))
    pairs = pairs.where(apart <= (F.col("a.n") + F.col("b.n")) * ((1 - least) / (1 + least) + 1e-8))
    pairs = pairs.select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b")).distinct()
    full = pairs.join(base.select(F.col("id").alias("id_a"), F.col("g").alias("ga")), "id_a").join(base.select(F.col("id").alias("id_b"), F.col("g").alias("gb")), "id_b")
    alike = full.select("id_a", "id_b", F.round(jaccard(F.col("ga"), F.col("gb")), 9).alias("similarity")).where(F.col("similarity") >= least)
    each = alike.join(members.select(F.col("rep").alias("id_a"), F.col("id").alias("x")), "id_a").join(members.select(F.col("rep").alias("id_b"), F.col("id").alias("y")), "id_b")
    return each.select(F.least("x", "y").alias("id_a"), F.greatest("x", "y").alias("id_b"), "similarity").union(_copies(members))


def _copies(members: DataFrame) -> DataFrame:
    """Pairs of records with one text."""
    return members.alias("a").join(members.alias("b"), "rep").where("a.id < b.id").select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b"), F.lit(1.0).alias("similarity"))


def match_by_minhash(records: DataFrame, text: str, least: float, tables: int = 8) -> DataFrame:
    """The same approximately, with the library's MinHash tables."""
    from pyspark.ml.feature import HashingTF, MinHashLSH

    base = HashingTF(inputCol="g", outputCol="x", numFeatures=1 << 18, binary=True).transform(records.select("id", grams(F.lower(text)).alias("g")))
    model = MinHashLSH(inputCol="x", outputCol="h", numHashTables=tables, seed=5).fit(base)
    pairs = model.approxSimilarityJoin(base, base, 1 - least, "distance").where("datasetA.id < datasetB.id")
    return pairs.select(F.col("datasetA.id").alias("id_a"), F.col("datasetB.id").alias("id_b"), F.round(1 - F.col("distance"), 6).alias("similarity"))


def debug(records: DataFrame, rule: MatchRule) -> DataFrame:
    """(id_a, id_b, similarity, passes) for pairs that meet a rule's equalities: what the text predicate says."""
    base = records.select("id", *rule.equal, grams(F.lower(rule.text)).alias("g"))
    pairs = base.alias("a").join(base.alias("b"), [F.col(f"a.{c}") == F.col(f"b.{c}") for c in rule.equal]).where("a.id < b.id")
    sim = F.round(jaccard(F.col("a.g"), F.col("b.g")), 6)
    return pairs.select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b"), sim.alias("similarity"), (sim >= rule.least).alias("passes"))
