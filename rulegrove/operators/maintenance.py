"""Keeping rule sets small and right. rules are (rule_id, type, words, ...); touch is (rule_id, type, item_id)."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator, Sequence
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order
from rulegrove.operators.language import branches, parse_pattern


def imprecise(evaluated: DataFrame, floor: float = 0.92, least: int = 5) -> DataFrame:
    return evaluated.where((F.col("n") >= least) & (F.col("precision") < floor))


def decaying(verdicts: DataFrame, window: int = 3, floor: float = 0.92) -> DataFrame:
    """(rule_id, period, moving, before) where the moving precision falls under the floor; verdicts are (rule_id, period, n, k)."""
    w = Window.partitionBy("rule_id").orderBy("period")
    moving = verdicts.withColumn("moving", F.sum("k").over(w.rowsBetween(1 - window, 0)) / F.sum("n").over(w.rowsBetween(1 - window, 0)))
    return moving.withColumn("before", F.lag("moving").over(w)).where((F.col("moving") < floor) & (F.col("before") >= floor)).select("rule_id", "period", F.round("moving", 6).alias("moving"), F.round("before", 6).alias("before"))


def orphans(rules: DataFrame, types: DataFrame) -> DataFrame:
    return rules.join(types, "type", "left_anti")


def reassign_split(touch: DataFrame, child_truth: DataFrame) -> DataFrame:
    """(rule_id, type, n): the child type that most of a rule's items have after a split, ties by name."""
    n = touch.join(child_truth, "item_id").groupBy("rule_id", "child").agg(F.count("*").alias("n"))
    return n.groupBy("rule_id").agg(F.min_by(F.struct("child", "n"), F.struct(-F.col("n"), "child")).alias("b")).select("rule_id", F.col("b.child").alias("type"), "b.n")


def dead(rules: DataFrame, touch: DataFrame) -> DataFrame:
    return rules.join(touch.select("rule_id").distinct(), "rule_id", "left_anti")


def shared_counts(touch: DataFrame) -> DataFrame:
    """(a, b, both, n_a, n_b) for rules of one type that share items, by cells of items with the same rules, so each pair counts cells."""
    n = touch.groupBy("type", "rule_id").agg(F.count("*").alias("n"))
    sets = touch.groupBy("type", "item_id").agg(F.sort_array(F.collect_set("rule_id")).alias("rules")).groupBy("type", "rules").agg(F.count("*").alias("n"))
    pairs = sets.select("type", "n", "rules", F.explode("rules").alias("a")).select("type", "n", "a", F.explode("rules").alias("b")).where("a <> b").groupBy("type", "a", "b").agg(F.sum("n").alias("both"))
    return pairs.join(n.select("type", F.col("rule_id").alias("a"), F.col("n").alias("n_a")), ["type", "a"]).join(n.select("type", F.col("rule_id").alias("b"), F.col("n").alias("n_b")), ["type", "b"])


def subsumed_by_data(touch: DataFrame) -> DataFrame:
    """(rule_id, covered_by): a rule whose items another of its type touches too; of equals the larger id is the one to go."""
    p = shared_counts(touch).where("both = n_a and (n_b > n_a or a > b)")
    return p.select(F.col("a").alias("rule_id"), F.col("b").alias("covered_by"))


def subsumed_by_words(rules: DataFrame) -> DataFrame:
    """(rule_id, covered_by): a sequence rule whose words hold those of another of its type in order; pairs meet by the shorter one's first word."""
    long = rules.select("type", "rule_id", "words", F.explode(F.array_distinct("words")).alias("head"))
    short = rules.select("type", F.col("rule_id").alias("covered_by"), F.col("words").alias("short"), F.get("words", F.lit(0)).alias("head"))
    return long.join(short, ["type", "head"]).where((F.col("rule_id") != F.col("covered_by")) & contains_in_order(F.col("words"), F.col("short"))).select("rule_id", "covered_by")


def overlapping(touch: DataFrame, least: float) -> DataFrame:
    """(a, b, jaccard, containment) of rules of a type whose coverages overlap by `least` or more."""
    p = shared_counts(touch).where("a < b")
    out = p.select("a", "b", F.round(F.col("both") / (F.col("n_a") + F.col("n_b") - F.col("both")), 6).alias("jaccard"), F.round(F.col("both") / F.least("n_a", "n_b"), 6).alias("containment"))
    return out.where(F.col("jaccard") >= least)


def conflicts(touch: DataFrame) -> DataFrame:
    """(a, b, n): whitelist rules that give different types to the same items."""
    sets = touch.groupBy("item_id").agg(F.sort_array(F.collect_set(F.struct("rule_id", "type"))).alias("rules")).groupBy("rules").agg(F.count("*").alias("n"))
    pairs = sets.select("n", "rules", F.explode("rules").alias("a")).select("n", "a", F.explode("rules").alias("b")).where("a.rule_id < b.rule_id and a.type <> b.type")
    return pairs.groupBy(F.col("a.rule_id").alias("a"), F.col("b.rule_id").alias("b")).agg(F.sum("n").alias("n"))


def consolidate(rules: DataFrame) -> DataFrame:
    """One rule a type from its patterns, which are kept as parents so that blame can still go to a part."""
    return rules.groupBy("type").agg(F.array_join(F.sort_array(F.collect_list("pattern")), "|").alias("pattern"), F.sort_array(F.collect_list("rule_id")).alias("parents")).select(F.concat(F.lit("all:"), "type").alias("rule_id"), "type", "pattern", "parents")


def split(rule_id: str, pattern: str, parts: Callable[[str], list[str]] = branches) -> list[tuple[str, str]]:
    """A composite rule's branches as rules of their own."""
    return [(f"{rule_id}.{k}", b) for k, b in enumerate(parts(pattern), 1)]


def split_rules(rules: DataFrame) -> DataFrame:
    """(rule_id, pattern) of the branches of every rule; a null pattern has none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = lru_cache(1 << 16)(branches)
        for b in batches:
            parts = [x for r, p in zip(b["rule_id"].to_pylist(), b["pattern"].to_pylist()) if p is not None for x in split(r, p, known)]
            yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string())], ["rule_id", "pattern"])

    return rules.select("rule_id", "pattern").mapInArrow(run, "rule_id string, pattern string")


def ruleset_diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(rule_id, change): added, removed or changed between two versions of (rule_id, pattern)."""
    both = old.withColumnRenamed("pattern", "was").join(new.withColumnRenamed("pattern", "now"), "rule_id", "full")
    change = F.when(F.col("was").isNull(), "added").when(F.col("now").isNull(), "removed").when(F.col("was") != F.col("now"), "changed")
    return both.select("rule_id", change.alias("change")).where("change is not null")


# ---- containment of regex languages -------------------------------------------------

OTHER = "\0"  # stands for all characters that neither pattern names


def _alphabet(node: tuple) -> set[str]:
    if node[0] == "char":
        return {node[1]}
    if node[0] == "class":
        raise ValueError("classes are not decided")
    kids = node[1] if node[0] in ("seq", "alt") else [node[1]] if node[0] in ("group", "rep") else []
    return set().union(*map(_alphabet, kids)) if kids else set()


EMPTY, EPSILON = ("never",), ("seq", ())


def _nullable(n: tuple) -> bool:
    kind = n[0]
    return kind == "seq" and all(map(_nullable, n[1])) or kind == "alt" and any(map(_nullable, n[1])) or kind == "group" and _nullable(n[1]) or kind == "rep" and (n[2] == 0 or _nullable(n[1]))


def _seq(*parts: tuple) -> tuple:
    flat = [q for p in parts for q in (p[1] if p[0] == "seq" else (p,))]
    return EMPTY if EMPTY in flat else flat[0] if len(flat) == 1 else ("seq", tuple(flat))


def _alt(parts: Sequence[tuple]) -> tuple:
    flat = sorted({q for p in parts for q in (p[1] if p[0] == "alt" else (p,)) if q != EMPTY}, key=repr)
    return EMPTY if not flat else flat[0] if len(flat) == 1 else ("alt", tuple(flat))


def _derive(n: tuple, c: str) -> tuple:
    """What may follow once c is read."""
    kind = n[0]
    if kind == "char":
        return EPSILON if n[1] == c else EMPTY
    if kind == "any":
        return EPSILON
    if kind == "group":
        return _derive(n[1], c)
    if kind == "alt":
        return _alt([_derive(p, c) for p in n[1]])
    if kind == "rep":
        if n[3] == 0:
            return EMPTY
        return _seq(_derive(n[1], c), ("rep", n[1], max(0, n[2] - 1), None if n[3] is None else n[3] - 1))
    if kind == "seq" and n[1]:
        first, rest = n[1][0], ("seq", n[1][1:])
        out = [_seq(_derive(first, c), rest)]
        return _alt([*out, _derive(rest, c)]) if _nullable(first) else out[0]
    return EMPTY


def regex_contains(wide: str, narrow: str, budget: int = 5000) -> bool | None:
    """Whether every text in which `narrow` is found holds `wide` too; None if more than `budget` states would be needed."""
    gap = ("rep", ("any",), 0, None)
    a, b = (_seq(gap, parse_pattern(p), gap) for p in (narrow, wide))
    letters = sorted(_alphabet(a) | _alphabet(b)) + [OTHER]
    seen, todo = {(a, b)}, deque([(a, b)])
    while todo:
        x, y = todo.popleft()
        if _nullable(x) and not _nullable(y):
            return False
        for c in letters:
            nxt = (_derive(x, c), _derive(y, c))
            if nxt[0] != EMPTY and nxt not in seen:
                if len(seen) >= budget:
                    return None
                seen.add(nxt)
                todo.append(nxt)
    return True
