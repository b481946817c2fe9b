"""The classification pipeline: gate, classifiers, vote, decline, filter, sampling, acceptance, repair."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.functions.text import md5_rank_key
from rulegrove.operators.rules import regex_touches, small, white_then_black
from rulegrove.sources.storage import written

FLOOR = 0.92


def gate(items: DataFrame, decided: Sequence[tuple[str, str]]) -> DataFrame:
    """Items with `gate_type`: the type of the first (SQL condition, type) that holds, else null."""
    column = F.lit(None).cast("string")
    for condition, type_ in reversed(decided):
        column = F.when(F.expr(condition), type_).otherwise(column)
    return items.withColumn("gate_type", column)


def predictions(classifier: str, df: DataFrame, weight: float) -> DataFrame:
    return df.select("item_id", F.lit(classifier).alias("classifier"), "type", F.lit(weight).alias("weight"))


def vote(predictions_: DataFrame) -> DataFrame:
    """(item_id, type, score, margin) of the best type of each item; ties by name; margin to the second best."""
    sums = predictions_.groupBy("item_id", "type").agg(F.round(F.sum("weight"), 6).alias("score"))
    w = Window.partitionBy("item_id").orderBy(F.desc("score"), "type")
    return sums.select("*", F.row_number().over(w).alias("rn"), F.round(F.col("score") - F.coalesce(F.lead("score").over(w), F.lit(0.0)), 6).alias("margin")).where("rn = 1").drop("rn")


def decline(votes: DataFrame, least: float, margin: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """Votes that are sure enough, and the others."""
    sure = (F.col("score") >= least) & (F.col("margin") >= margin)
    return votes.where(sure), votes.where(~sure)


def final_filter(final: DataFrame, items: DataFrame, forbidden: DataFrame) -> DataFrame:
    """Results without forbidden (brand, type) pairs."""
    return final.join(items.select("item_id", "brand"), "item_id").join(small(forbidden), ["brand", "type"], "left_anti").select(*final.columns)


def sample_results(results: DataFrame, n: int, seed: str) -> DataFrame:
    """A repeatable sample of n rows, in the order of a digest."""
    return results.orderBy(md5_rank_key(F.col("item_id"), seed), "item_id").limit(n)


def crowd(sample: DataFrame, truth: DataFrame, workers: int = 3) -> DataFrame:
    """Yes or no of a simulated crowd: each worker errs on items chosen by arithmetic; the majority counts."""
    right = (F.col("type") == F.col("truth")).cast("int")
    votes = sum((F.when((F.col("item_id") * 7 + w * 13) % 20 == 0, 1 - right).otherwise(right) for w in range(workers)), F.lit(0))
    return sample.join(truth, "item_id").withColumn("ok", votes * 2 > workers)


def accept(verdicts: DataFrame, by: Sequence[str], floor: float = FLOOR) -> DataFrame:
    """Precision of each batch on its verdicts, and whether it is accepted."""
    return verdicts.groupBy(*by).agg(F.count("*").alias("n"), F.count_if("ok").alias("n_ok")).withColumn("precision", F.round(F.col("n_ok") / F.col("n"), 6)).withColumn("accepted", F.col("precision") >= floor)


def manual_queue(declined: DataFrame, items: DataFrame, n: int) -> DataFrame:
    """The declined items worth most."""
    return declined.join(items.select("item_id", "price"), "item_id").orderBy(F.desc("price"), "item_id").limit(n).select("item_id", "price")


def explain(module: DataFrame, final: DataFrame) -> DataFrame:
    """The rules that speak for each final type."""
    return final.join(module, ["item_id", "type"]).select("item_id", "type", F.array_join("rule_ids", ",").alias("rule_ids"))


def blame(flagged: DataFrame, module: DataFrame) -> DataFrame:
    """How many flagged results each rule stands behind."""
    return flagged.select("item_id", "type").join(module, ["item_id", "type"]).select(F.explode("rule_ids").alias("rule_id")).groupBy("rule_id").agg(F.count("*").alias("errors"))


@dataclass(frozen=True)
class RuleState:
    """A version of the rule set; every change gives the next version and keeps the ones before."""

    white: tuple[tuple[str, str, str], ...]
    black: tuple[tuple[str, str, str], ...] = ()
    off_rules: frozenset[str] = frozenset()
    off_types: frozenset[str] = frozenset()
    off_vendors: frozenset[int] = frozenset()
    off_pairs: frozenset[tuple[int, str]] = frozenset()
    history: tuple[RuleState, ...] = ()

    def change(self, **parts) -> RuleState:
        return replace(self, history=(*self.history, self), **parts)

    def scale_down(self, rules: Sequence[str] = (), types: Sequence[str] = (), vendors: Sequence[int] = (), pairs: Sequence[tuple[int, str]] = ()) -> RuleState:
        """Without some rules, types, vendors, or types of single vendors."""
        return self.change(off_rules=self.off_rules | set(rules), off_types=self.off_types | set(types), off_vendors=self.off_vendors | set(vendors), off_pairs=self.off_pairs | set(pairs))

    def scale_up(self, rules: Sequence[tuple[str, str, str]]) -> RuleState:
        return self.change(white=self.white + tuple(rules))

    def restore(self, version: int) -> RuleState:
        old = self.history[version]
        return self.change(white=old.white, black=old.black, off_rules=old.off_rules, off_types=old.off_types, off_vendors=old.off_vendors, off_pairs=old.off_pairs)

    def on(self, rules: Sequence[tuple[str, str, str]]) -> list[tuple[str, str, str]]:
        return [r for r in rules if r[0] not in self.off_rules and r[2] not in self.off_types]

    def changed_from(self, other: RuleState) -> list[tuple[str, str, str]]:
        """Rules that are in force in one of the two states only."""
        a, b = ({("w", *r) for r in x.on(x.white)} | {("b", *r) for r in x.on(x.black)} for x in (self, other))
        return sorted({r[1:] for r in a ^ b})

    def rerun(self, items: DataFrame, results: DataFrame, before: RuleState) -> DataFrame:
        """What `run` gives, from the results of another state: only items that a changed rule touches are run again, an item without results among them."""
        changed = self.changed_from(before)
        if not changed:
            return results
        affected = regex_touches(items, changed).select("item_id").distinct()
        return results.join(affected, "item_id", "left_anti").unionByName(self.run(items.join(affected, "item_id", "left_semi")))

    def serve(self, listings: DataFrame, results: DataFrame) -> DataFrame:
        """Listings (order_id, line_no, vendor, item_id) with the types that stand for them; null types go to the manual queue."""
        off = F.col("vendor").isin(sorted(self.off_vendors)) if self.off_vendors else F.lit(False)
        for vendor, type_ in sorted(self.off_pairs):
            off |= (F.col("vendor") == vendor) & (F.col("found") == type_)
        rows = listings.select("order_id", "line_no", "vendor", "item_id").join(results.select("item_id", F.col("type").alias("found")), "item_id", "left")
        return rows.select("order_id", "line_no", "vendor", "item_id", F.when(~off, F.col("found")).alias("type"))

    def run(self, items: DataFrame) -> DataFrame:
        """(item_id, type, rule_ids) of the rules in force."""
        white, black = self.on(self.white), self.on(self.black)
        touched = regex_touches(items, white) if white else items.selectExpr("item_id", "'' as rule_id", "'' as type").where("false")
        banned = regex_touches(items, black) if black else touched.where("false")
        return white_then_black(touched, banned)


def improve(items: DataFrame, truth: DataFrame, state: RuleState, patch: Callable[[DataFrame, RuleState], RuleState], rounds: int = 5, floor: float = FLOOR, sample: int = 200) -> tuple[RuleState, list[float]]:
    """Run, sample, ask, and let `patch` change the rules from the flagged pairs, until a sample is good enough. After the first round only items that a changed rule touches run again; results are written each round."""
    seen: list[float] = []
    results, before = written(state.run(items)), state
    for k in range(rounds):
        if k:
            results, before = written(state.rerun(items, results, before)), state
        verdicts = crowd(sample_results(results, sample, f"round{k}"), truth)
        row = verdicts.agg(F.count("*").alias("n"), F.count_if("ok").alias("ok")).first()
        seen.append(row["ok"] / max(1, row["n"]))
        if seen[-1] >= floor:
            break
        state = patch(verdicts.where("not ok"), state)
    return state, seen


def quality(final: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision, recall and declined share over all items with a truth."""
    t = truth.join(final.select("item_id", "type"), "item_id", "left")
    return t.agg(
        F.round(F.count_if(F.col("type") == F.col("truth")) / F.nullif(F.count("type"), F.lit(0)), 6).alias("precision"),
        F.round(F.count_if(F.col("type") == F.col("truth")) / F.nullif(F.count("*"), F.lit(0)), 6).alias("recall"),
        F.round(F.count_if(F.col("type").isNull()) / F.nullif(F.count("*"), F.lit(0)), 6).alias("declined"),
    )
