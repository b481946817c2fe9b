"""Choosing a set of rules: plain greedy, tiered greedy, the marginal objective, top-q and the exact optimum.

Greedy choice runs for each type on cells: titles with the same set of touching
rules are one row with a count, which gives the same picks. A type is one group
of an applyInPandas call, unless its cells name more than MOST_ENTRIES rules in
all: then it is picked by one aggregate over its cells for each rule chosen, with
the same picks. No titles, no rules or no touches: nothing is chosen.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Sequence
from itertools import combinations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.operators.rules import small
from rulegrove.sources.storage import written

TINY = 1e-9


def weight(touch: DataFrame) -> Column:
    """How many titles an item_id of the touches stands for: n, if equal titles are one, else 1."""
    return F.col("n") if "n" in touch.columns else F.lit(1).cast("long")


def cells(touch: DataFrame) -> DataFrame:
    """(type, rule_set, n): titles by the set of rules that touch them."""
    sets = touch.groupBy("type", "item_id").agg(F.sort_array(F.collect_set("rule_id")).alias("rule_set"), F.max(weight(touch)).alias("n"))
    return sets.groupBy("type", "rule_set").agg(F.sum("n").alias("n"))


def pick_greedily(cover: dict[str, dict[int, int]], conf: dict[str, float], q: int, covered: set[int]) -> list[tuple[str, int]]:
    """(rule, newly covered titles) in order of choice: the largest product of new titles and confidence, until q or nothing new.

    A product can only fall as more is covered, so a rule whose product is fresh and
    still the largest is the choice (lazy evaluation). Ties: more new titles, more
    confidence, smaller id.
    """
    fresh = lambda r: sum(n for c, n in cover[r].items() if c not in covered)
    key = lambda r, new: (-new * max(conf[r], TINY), -new, -conf[r], r)
    heap = [(key(r, new := fresh(r)), r, new, 0) for r in cover]
    heapq.heapify(heap)
    out: list[tuple[str, int]] = []
    while heap and len(out) < q:
        k, r, new, at = heapq.heappop(heap)
        if at < len(out):
            new = fresh(r)
            heapq.heappush(heap, (key(r, new), r, new, len(out)))
            continue
        if new == 0:
            break
        out.append((r, new))
        covered.update(cover[r])
    return out


def _covers(group: pd.DataFrame) -> dict[str, dict[int, int]]:
    cover: dict[str, dict[int, int]] = {}
    for k, (rules, n) in enumerate(zip(group["rule_set"], group["n"])):
        for r in rules:
            cover.setdefault(r, {})[k] = int(n)
    return cover


OUT = "type string, rule_id string, pick int, gain long, tier string"
#: Rules named by the cells of a type, counted with repeats, that one task may hold.
MOST_ENTRIES = 20_000_000
Pick = tuple[str, int, str]


def _grouped(touch: DataFrame, conf: DataFrame, choose: Callable[[dict, dict], list[Pick]], wide: Callable[[DataFrame, DataFrame], list[Pick]], most: int) -> DataFrame:
    """Runs `choose` (covers, confidences) for each type in a task of its own, and `wide` (cells, confidences) for types too large for that."""
    rows, conf = written(cells(touch)), conf.select("type", "rule_id", "conf")
    large = [r["type"] for r in rows.groupBy("type").agg(F.sum(F.size("rule_set")).alias("entries")).where(F.col("entries") > most).select("type").collect()]

    def run(key: tuple, group: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        picked = choose(_covers(group), dict(zip(own["rule_id"], own["conf"])))
        return pd.DataFrame([(key[0], r, k, gain, tier) for k, (r, gain, tier) in enumerate(picked, 1)], columns=["type", "rule_id", "pick", "gain", "tier"])

    keep = lambda df: df.where(~F.col("type").isin(large)) if large else df
    out = keep(rows).groupBy("type").cogroup(keep(conf).groupBy("type")).applyInPandas(run, OUT)
    for t in large:
        picked = wide(rows.where(F.col("type") == t), conf.where(F.col("type") == t))
        out = out.union(touch.sparkSession.createDataFrame([(t, r, k, gain, tier) for k, (r, gain, tier) in enumerate(picked, 1)], OUT))
    return out


def select_greedy(touch: DataFrame, conf: DataFrame, q: int = 500, most: int = MOST_ENTRIES) -> DataFrame:
    return _grouped(touch, conf, lambda cover, c: [(r, n, "all") for r, n in pick_greedily(cover, c, q, set())], lambda rows, c: [(r, n, "all") for r, n in greedy_wide(rows, c, q)], most)


def tiers(cover: dict[str, dict[int, int]], conf: dict[str, float], q: int, alpha: float) -> list[Pick]:
    covered: set[int] = set()
    high = pick_greedily({r: x for r, x in cover.items() if conf[r] >= alpha}, conf, q, covered)
    low = pick_greedily({r: x for r, x in cover.items() if conf[r] < alpha}, conf, q - len(high), covered)
    return [(r, n, "high") for r, n in high] + [(r, n, "low") for r, n in low]


def tiers_wide(rows: DataFrame, conf: DataFrame, q: int, alpha: float) -> list[Pick]:
    high = greedy_wide(rows, conf.where(F.col("conf") >= alpha), q)
    low = greedy_wide(rows, conf.where(F.col("conf") < alpha), q - len(high), [r for r, _ in high])
    return [(r, n, "high") for r, n in high] + [(r, n, "low") for r, n in low]


def select_tiered(touch: DataFrame, conf: DataFrame, q: int = 500, alpha: float = 0.7, most: int = MOST_ENTRIES) -> DataFrame:
    """Confident rules first; the others only for what those leave and while fewer than q are chosen."""
    return _grouped(touch, conf, lambda cover, c: tiers(cover, c, q, alpha), lambda rows, c: tiers_wide(rows, c, q, alpha), most)


def pick_marginally(cover: dict[str, dict[int, int]], conf: dict[str, float], q: int) -> list[Pick]:
    """Greedy on the objective itself: the gain is what a rule adds to the sum of each title's best confidence. Gains only fall, so they are worked out again only for rules that come first."""
    best: dict[int, float] = {}
    out: list[Pick] = []
    gain = lambda r: round(sum(n * max(0.0, conf[r] - best.get(c, 0.0)) for c, n in cover[r].items()), 9)
    heap = [(-gain(r), -conf[r], r, 0) for r in cover]
    heapq.heapify(heap)
    while heap and len(out) < q:
        g, c, r, at = heapq.heappop(heap)
        if at < len(out):
            heapq.heappush(heap, (-gain(r), c, r, len(out)))
            continue
        if g >= 0:
            break
        out.append((r, sum(n for cell, n in cover[r].items() if cell not in best), "all"))
        best |= {cell: max(conf[r], best.get(cell, 0.0)) for cell in cover[r]}
    return out


def select_marginal(touch: DataFrame, conf: DataFrame, q: int = 500, most: int = MOST_ENTRIES) -> DataFrame:
    return _grouped(touch, conf, lambda cover, c: pick_marginally(cover, c, q), lambda rows, c: marginal_wide(rows, c, q), most)


def select_topq(conf: DataFrame, q: int, by: str) -> DataFrame:
    w = Window.partitionBy("type").orderBy(F.desc(by), "rule_id")
    return conf.withColumn("pick", F.row_number().over(w)).where(F.col("pick") <= q).select("type", "rule_id", "pick")


def objective(selection: DataFrame, touch: DataFrame, conf: DataFrame) -> DataFrame:
    """(type, objective, covered): the sum over touched titles of the best confidence among chosen rules."""
    rows = touch.select("type", "rule_id", "item_id", weight(touch).alias("n"))
    # the few chosen rules may be broadcast; touches look as small as the titles that they are made of, and must not be
    chosen = written(selection.select("type", "rule_id").join(conf.select("rule_id", "conf"), "rule_id"))
    best = rows.join(small(chosen), ["type", "rule_id"]).groupBy("type", "item_id").agg(F.max("conf").alias("best"), F.max("n").alias("n"))
    return best.groupBy("type").agg(F.round(F.sum(F.col("best") * F.col("n")), 6).alias("objective"), F.sum("n").alias("covered"))


def select_exact(cover: dict[str, set], conf: dict[str, float], q: int) -> tuple[float, tuple[str, ...]]:
    """The best set of at most q rules by trying all; for tiny inputs."""
    if len(cover) > 15:
        raise ValueError("too many rules to try all sets")
    value = lambda s: sum(max(conf[r] for r in s if p in cover[r]) for p in set().union(*(cover[r] for r in s)))
    return max(((value(s), s) for n in range(1, q + 1) for s in combinations(sorted(cover), n)), default=(0.0, ()))


def greedy_wide(rows: DataFrame, conf: DataFrame, q: int, picked: Sequence[str] = ()) -> list[tuple[str, int]]:
    """Plain greedy for one type by DataFrame steps; cells that a rule in `picked` touches are covered already. A step filters the cells by the rules chosen so far, so plans don't grow."""
    out: list[tuple[str, int]] = []
    scored = conf.select("rule_id", F.greatest("conf", F.lit(TINY)).alias("c"), "conf")
    while len(out) < q:
        gone = [*picked, *(r for r, _ in out)]
        left = rows.where(~F.arrays_overlap("rule_set", F.array(*map(F.lit, gone)))) if gone else rows
        new = left.select(F.explode("rule_set").alias("rule_id"), "n").groupBy("rule_id").agg(F.sum("n").alias("new")).join(scored, "rule_id")
        best = new.orderBy(F.desc(F.col("new") * F.col("c")), F.desc("new"), F.desc("conf"), "rule_id").first()
        if best is None:
            break
        out.append((best["rule_id"], best["new"]))
    return out


def marginal_wide(rows: DataFrame, conf: DataFrame, q: int) -> list[Pick]:
    """The marginal objective for one type by DataFrame steps."""
    out: list[Pick] = []
    known: list[Column] = []
    while len(out) < q:
        best_of = F.array_max(F.array(F.lit(0.0), *known))
        entries = rows.select(F.explode("rule_set").alias("rule_id"), "n", best_of.alias("best"))
        gains = entries.join(conf.select("rule_id", "conf"), "rule_id").groupBy("rule_id", "conf").agg(F.round(F.sum(F.col("n") * F.greatest(F.lit(0.0), F.col("conf") - F.col("best"))), 9).alias("gain"), F.sum(F.when(F.col("best") == 0, F.col("n")).otherwise(0)).alias("new"))
        top = gains.where("gain > 0").orderBy(F.desc("gain"), F.desc("conf"), "rule_id").first()
        if top is None:
            break
        out.append((top["rule_id"], top["new"], "all"))
        known.append(F.when(F.array_contains("rule_set", top["rule_id"]), top["conf"]).otherwise(0.0))
    return out


def review_queue(selection: DataFrame, touch: DataFrame) -> DataFrame:
    """Chosen rules with their touches, low tier first, then by impact."""
    n = touch.groupBy("rule_id").agg(F.sum(weight(touch)).alias("impact"))
    return selection.join(n, "rule_id", "left").na.fill(0, ["impact"]).orderBy(F.desc("tier"), F.desc("impact"), "rule_id").select("type", "rule_id", "tier", "impact")


def selected_rules(selection: DataFrame, rules: DataFrame) -> DataFrame:
    return rules.join(selection.select("type", "rule_id", "tier"), ["type", "rule_id"])


