"""Column functions over texts and token arrays; all are built from Spark's own expressions."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def tokens(text: Column) -> Column:
    """Runs of letters and digits."""
    return F.regexp_extract_all(text, F.lit(r"([\p{L}\p{N}]+)"), F.lit(1))


def contains_in_order(words: Column, wanted: Column) -> Column:
    """Whether the words hold the wanted ones in this order, with gaps allowed: a fold that waits for the next wanted word."""
    return F.aggregate(words, F.lit(0), lambda at, w: F.when((at < F.size(wanted)) & (w == F.get(wanted, at)), at + 1).otherwise(at)) == F.size(wanted)


def once(value: Column, use: Callable[[Column], Column]) -> Column:
    """`use` of a value that is worked out once, however often its expression stands there."""
    return F.get(F.transform(F.array(value), use), 0)


def grams(text: Column, n: int = 3) -> Column:
    """Distinct character n-grams, in time linear in the text; a shorter text is one gram."""
    cut = lambda c: F.transform(F.sequence(F.lit(0), F.greatest(F.size(c) - n, F.lit(0))), lambda i: F.concat_ws("", *[F.get(c, i + k) for k in range(n)]))
    return F.array_distinct(once(F.split(text, ""), cut))


def jaccard(a: Column, b: Column) -> Column:
    """Similarity of two arrays of distinct values; 0 for two empty ones."""
    return once(F.size(F.array_intersect(a, b)), lambda both: F.coalesce(both / F.nullif(F.size(a) + F.size(b) - both, F.lit(0)), F.lit(0.0)))


def sub_sequences(words: Column, least: int, most: int) -> Column:
    """All distinct sub-sequences (in order, gaps allowed) of `least` to `most` words, for short titles."""
    level = F.transform(F.sequence(F.lit(1), F.size(words)), lambda i: F.struct(F.array(F.get(words, i - 1)).alias("seq"), i.alias("end")))
    out = []
    for n in range(1, most + 1):
        if n >= least:
            out.append(F.transform(level, lambda s: s["seq"]))
        if n < most:
            level = F.flatten(F.transform(level, lambda s: F.transform(F.filter(F.sequence(F.lit(1), F.size(words)), lambda j: j > s["end"]), lambda j: F.struct(F.concat(s["seq"], F.array(F.get(words, j - 1))).alias("seq"), j.alias("end")))))
    return F.array_distinct(F.flatten(F.array(*out)))


def any_of(words: Column, dictionary: Sequence[str]) -> Column:
    return F.arrays_overlap(words, F.array(*map(F.lit, dictionary)))


def md5_rank_key(column: Column, seed: str) -> Column:
    """The key of a repeatable sample: order by it and take the first rows."""
    return F.md5(F.concat(column.cast("string"), F.lit(":" + seed)))
