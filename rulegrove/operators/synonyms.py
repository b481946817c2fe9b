"""Growing a rule's disjunction: candidates from their contexts, ranked, re-ranked by feedback.

A task is words to the left, a slot with golden words, and words to the right;
left and right words and golden phrases are regexes matched on whole tokens. A
candidate is any phrase of 1..k tokens in the slot's place, at every place of a
title. Vectors are long rows (owner, side, token, w); only the mean vectors are
kept between rounds of feedback, so no round reads the titles again.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.operators.language import DialectError, expansions, parse_pattern, to_text
from rulegrove.operators.rules import small

PREFIX, SUFFIX = "p", "s"


@dataclass(frozen=True)
class Task:
    left: tuple[str, ...]
    golden: tuple[str, ...]
    right: tuple[str, ...]
    type: str = ""

    @classmethod
    def from_pattern(cls, text: str, type_: str = "") -> Task:
        """From a rule such as `(small | red | \\syn) rings?`: exactly one slot, in one group of alternatives."""
        if text.count("\\syn") != 1:
            raise DialectError(f"{text!r} must mark one disjunction")
        node = parse_pattern(text.strip())
        parts = node[1] if node[0] == "seq" else (node,)
        where = [k for k, p in enumerate(parts) if p[0] == "group" and "\\syn" in to_text(p)]
        if not where:
            raise DialectError("the slot must stand in a group")
        inner = parts[where[0]][1]
        golden = [to_text(b) for b in (inner[1] if inner[0] == "alt" else (inner,)) if b != ("slot",)]
        words = lambda ps: tuple(w for w in re.split(r"(?: |\.\*)+", "".join(map(to_text, ps)).strip()) if w)
        return cls(words(parts[: where[0]]), tuple(golden), words(parts[where[0] + 1 :]), type_)

    def gap_patterns(self, k: int = 3) -> list[str]:
        """The generalised patterns: 1..k words in the slot's place."""
        return [" ".join([*self.left, r"(\w+" + r"\s+\w+" * (n - 1) + ")", *self.right]) for n in range(1, k + 1)]

    def expanded(self, found: Sequence[str]) -> str:
        return " ".join([*self.left, "(" + "|".join([*self.golden, *(f for f in found if f not in self.golden)]) + ")", *self.right])


def expand_all_slots(patterns: Sequence[str], run: Callable[[Task], Sequence[str]]) -> list[str]:
    """Rules with one slot each, expanded in turn."""
    return [(t := Task.from_pattern(p)).expanded(run(t)) for p in patterns]


def _full(word: Column, pattern: str) -> Column:
    finite = expansions(parse_pattern(pattern))
    return word.isin(finite) if finite else word.rlike(f"^(?:{pattern})$")


def extract_matches(items: DataFrame, task: Task, k: int = 3, window: int = 5, strict_space: bool = True) -> DataFrame:
    """(match_id, item_id, gap, cand, prefix, suffix, is_golden) of every place and gap size. Map-only, and made inside the row: a long text is not repeated for its places."""
    n_left, n_right = len(task.left), len(task.right)
    rows = items.select("item_id", "tokens", F.regexp_replace("title", r"\s+", " ").alias("line")) if strict_space else items.select("item_id", "tokens")

    def fits(at: Column, gap: int) -> Column:
        out = F.lit(True)
        for j, p in enumerate(task.left):
            out &= _full(F.get("tokens", at - n_left + j), p)
        for j, p in enumerate(task.right):
            out &= _full(F.get("tokens", at + gap + j), p)
        return out

    def match(at: Column, gap: int) -> Column:
        # the fixed words belong to the match, so contexts lie outside of them
        after, before = at + gap + n_right, at - n_left
        return F.struct(
            F.lit(gap).alias("gap"), at.alias("at"), F.array_join(F.slice("tokens", at + 1, gap), " ").alias("cand"), F.array_join(F.slice("tokens", at + 1, gap + n_right), " ").alias("whole"),
            F.slice("tokens", F.greatest(before - window, F.lit(0)) + 1, F.least(before, F.lit(window))).alias("prefix"), F.slice("tokens", after + 1, window).alias("suffix"),
        )

    def places(gap: int) -> Column:
        last = F.size("tokens") - gap - n_right
        return F.when(last >= n_left, F.transform(F.filter(F.sequence(F.lit(n_left), last), lambda at: fits(at, gap)), lambda at: match(at, gap))).otherwise(F.array())

    m = rows.select("*", F.explode(F.concat(*map(places, range(1, k + 1)))).alias("x")).select(*[c for c in rows.columns if c != "tokens"], "x.*")
    if strict_space:
        m = m.where(F.contains("line", F.col("whole")))
    golden = F.lit(False)
    for g in task.golden:
        golden |= _full(F.col("cand"), g)
    return m.select(F.concat_ws(":", "item_id", "gap", "at").alias("match_id"), "item_id", "gap", "cand", "prefix", "suffix", golden.alias("is_golden"))


def matches_of(items: DataFrame, tasks: dict[str, Task], k: int = 3, window: int = 5) -> DataFrame:
    """Matches of several tasks with a column `task`; match ids are told apart by it.

    Tasks with as many fixed words on each side, all of finitely many forms, share one plan: every phrase is
    made once and meets the tasks by the words beside it. The others run one by one.
    """
    shapes: dict[tuple[int, int], dict[str, Task]] = {}
    out = []
    for name, t in tasks.items():
        if t.left + t.right and all(expansions(parse_pattern(p)) for p in (*t.left, *t.right, *t.golden)):
            shapes.setdefault((len(t.left), len(t.right)), {})[name] = t
        else:
            out.append(extract_matches(items, t, k, window).withColumn("task", F.lit(name)))
    out += [_met(items, group, *shape, k, window) for shape, group in shapes.items()]
    columns = ("task", F.concat_ws(":", "task", "match_id").alias("match_id"), "item_id", "gap", "cand", "prefix", "suffix", "is_golden")
    return reduce(DataFrame.union, [m.select(*columns) for m in out])


def _met(items: DataFrame, tasks: dict[str, Task], n_left: int, n_right: int, k: int, window: int) -> DataFrame:
    spark = items.sparkSession
    forms = lambda words: [list(c) for c in product(*(expansions(parse_pattern(w)) for w in words))]
    beside_ = spark.createDataFrame([(name, a, b) for name, t in tasks.items() for a in forms(t.left) for b in forms(t.right)], "task string, left array<string>, right array<string>")
    golden = spark.createDataFrame([(name, g, True) for name, t in tasks.items() for p in t.golden for g in sorted(set(expansions(parse_pattern(p))))], "task string, cand string, is_golden boolean").distinct()

    def place(at: Column, gap: int) -> Column:
        after, before = at + gap + n_right, at - n_left
        return F.struct(
            F.lit(gap).alias("gap"), at.alias("at"), F.array_join(F.slice("tokens", at + 1, gap), " ").alias("cand"), F.array_join(F.slice("tokens", at + 1, gap + n_right), " ").alias("whole"),
            F.slice("tokens", before + 1, n_left).alias("left"), F.slice("tokens", at + gap + 1, n_right).alias("right"),
            F.slice("tokens", F.greatest(before - window, F.lit(0)) + 1, F.least(before, F.lit(window))).alias("prefix"), F.slice("tokens", after + 1, window).alias("suffix"),
        )

    def places(gap: int) -> Column:
        last = F.size("tokens") - gap - n_right
        return F.when(last >= n_left, F.transform(F.sequence(F.lit(n_left), last), lambda at: place(at, gap))).otherwise(F.array())

    rows = items.select("item_id", "tokens", F.regexp_replace("title", r"\s+", " ").alias("line"))
    m = rows.select("item_id", "line", F.explode(F.concat(*map(places, range(1, k + 1)))).alias("x")).select("item_id", "line", "x.*").join(small(beside_), ["left", "right"]).where(F.contains("line", F.col("whole")))
    return m.join(small(golden), ["task", "cand"], "left").select("task", F.concat_ws(":", "item_id", "gap", "at").alias("match_id"), "item_id", "gap", "cand", "prefix", "suffix", F.coalesce("is_golden", F.lit(False)).alias("is_golden"))


#: The columns that tell tasks apart where rows of several tasks are worked on together.
TASKS = ("task",)


def tfidf(matches: DataFrame, idf: bool = True, by: Sequence[str] = ()) -> DataFrame:
    """(match_id, cand, is_golden, side, token, w): frequency in the context times log(matches / matches that have the token on that side)."""
    sides = F.array(F.struct(F.lit(PREFIX).alias("side"), F.col("prefix").alias("words")), F.struct(F.lit(SUFFIX).alias("side"), F.col("suffix").alias("words")))
    own = (*by, "match_id", "cand", "is_golden")
    long = matches.select(*own, F.explode(sides).alias("c")).select(*own, "c.side", F.explode("c.words").alias("token"))
    tf = long.groupBy(*own, "side", "token").agg(F.count("*").alias("tf"))
    if not idf:
        return tf.withColumn("w", F.col("tf").cast("double")).drop("tf")
    df = tf.groupBy(*by, "side", "token").agg(F.count("*").alias("df"))
    return beside(tf.join(df, [*by, "side", "token"]), matches.groupBy(*by).agg(F.count("*").alias("m")), by).select(*own, "side", "token", (F.col("tf") * F.log(F.col("m") / F.col("df"))).alias("w"))


def beside(rows: DataFrame, totals: DataFrame, by: Sequence[str]) -> DataFrame:
    """Rows with the one row of totals, or that of their task."""
    return rows.join(totals, list(by)) if by else rows.crossJoin(F.broadcast(totals))


def unit_vectors(weights: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Each match's vector on each side at length 1; a zero vector stays zero."""
    norms = weights.groupBy("match_id", "side").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return weights.join(norms, ["match_id", "side"]).select(*by, "match_id", "cand", "is_golden", "side", "token", F.when(F.col("norm") > 0, F.col("w") / F.col("norm")).otherwise(0.0).alias("w"))


def mean_vectors(units: DataFrame, matches: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(cand, side, token, w) over all matches of each candidate."""
    n = matches.where("not is_golden").groupBy(*by, "cand").agg(F.count("*").alias("n"))
    return units.where("not is_golden").groupBy(*by, "cand", "side", "token").agg(F.sum("w").alias("s")).join(n, [*by, "cand"]).select(*by, "cand", "side", "token", (F.col("s") / F.col("n")).alias("w"))


def golden_vector(units: DataFrame, matches: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(side, token, w): the mean over all golden matches together."""
    n = matches.where("is_golden").groupBy(*by).agg(F.count("*").alias("n"))
    return beside(units.where("is_golden").groupBy(*by, "side", "token").agg(F.sum("w").alias("s")), n, by).select(*by, "side", "token", (F.col("s") / F.col("n")).alias("w"))


def score(means: DataFrame, golden: DataFrame, wp: float = 0.5, ws: float = 0.5, by: Sequence[str] = ()) -> DataFrame:
    """(cand, prefix_sim, suffix_sim, score): cosine with the golden vector on each side, blended; 0 where a norm is 0."""
    dots = means.join(golden.withColumnRenamed("w", "g"), [*by, "side", "token"], "left").groupBy(*by, "cand", "side").agg(F.sum(F.col("w") * F.coalesce("g", F.lit(0.0))).alias("dot"), F.sum(F.col("w") * F.col("w")).alias("own"))
    norms = golden.groupBy(*by, "side").agg(F.sum(F.col("w") * F.col("w")).alias("gold"))
    sims = dots.join(norms, [*by, "side"], "left").select(*by, "cand", "side", F.when((F.col("own") > 0) & (F.col("gold") > 0), F.col("dot") / F.sqrt(F.col("own") * F.col("gold"))).otherwise(0.0).alias("sim"))
    both = sims.groupBy(*by, "cand").agg(*[F.coalesce(F.max(F.when(F.col("side") == x, F.col("sim"))), F.lit(0.0)).alias(n) for x, n in ((PREFIX, "prefix_sim"), (SUFFIX, "suffix_sim"))])
    return both.select(*by, "cand", F.round("prefix_sim", 6).alias("prefix_sim"), F.round("suffix_sim", 6).alias("suffix_sim"), F.round(wp * F.col("prefix_sim") + ws * F.col("suffix_sim"), 6).alias("score"))


def rocchio(golden: DataFrame, means: DataFrame, right: Sequence[str], wrong: Sequence[str], alpha: float = 1.0, beta: float = 0.75, gamma: float = 0.15, clip: bool = False) -> DataFrame:
    """The golden vector moved to the right candidates' means and away from the wrong ones'; an empty set adds nothing."""
    out = golden.select("side", "token", (alpha * F.col("w")).alias("w"))
    for names, factor in ((right, beta), (wrong, -gamma)):
        if names:
            out = out.union(means.where(F.col("cand").isin(list(names))).select("side", "token", (factor / len(names) * F.col("w")).alias("w")))
    w = F.sum("w")
    return out.groupBy("side", "token").agg((F.greatest(w, F.lit(0.0)) if clip else w).alias("w"))


def rocchio_by_task(golden: DataFrame, means: DataFrame, feedback: DataFrame, alpha: float = 1.0, beta: float = 0.75, gamma: float = 0.15) -> DataFrame:
    """The same for several tasks; feedback is (task, cand, right), a page of candidates for each."""
    sizes = feedback.groupBy("task", "right").agg(F.count("*").alias("n"))
    factor = F.when(F.col("right"), beta / F.col("n")).otherwise(-gamma / F.col("n"))
    moves = means.join(F.broadcast(feedback.join(sizes, ["task", "right"])), ["task", "cand"]).select("task", "side", "token", (factor * F.col("w")).alias("w"))
    return golden.select("task", "side", "token", (alpha * F.col("w")).alias("w")).union(moves).groupBy("task", "side", "token").agg(F.sum("w").alias("w"))


def top_candidates(scores: DataFrame, k: int = 10, exclude: Sequence[str] = ()) -> DataFrame:
    return scores.where(~F.col("cand").isin(list(exclude)) if exclude else F.lit(True)).orderBy(F.desc("score"), "cand").limit(k)


def sample_titles(matches: DataFrame, items: DataFrame, per: int = 3) -> DataFrame:
    """A few titles for each candidate: those with the smallest ids."""
    few = matches.where("not is_golden").groupBy("cand").agg(F.slice(F.sort_array(F.collect_set("item_id")), 1, per).alias("ids")).select("cand", F.explode("ids").alias("item_id"))
    return few.join(items.select("item_id", "title"), "item_id").select("cand", "item_id", "title")


def rank_by_frequency(matches: DataFrame) -> DataFrame:
    """The baseline: how often each candidate stands in the slot."""
    return matches.where("not is_golden").groupBy("cand").agg(F.count("*").alias("n"))


class Session:
    """The loop with an analyst: pages of k candidates, feedback, re-ranking, until nothing is left, enough is found, or rounds are over."""

    def __init__(self, items: DataFrame, task: Task, analyst: Callable[[list[str]], Sequence[str]], k: int = 3, page: int = 10, window: int = 5, feedback: bool = True):
        self.task, self.analyst, self.page, self.feedback = task, analyst, page, feedback
        matches = extract_matches(items, task, k, window).persist()
        units = unit_vectors(tfidf(matches))
        self.means, self.golden = mean_vectors(units, matches).persist(), golden_vector(units, matches)
        self.matches, self.found, self.seen, self.rounds = matches, [], [], 0

    def run(self, target: int | None = None, most_rounds: int = 3) -> list[str]:
        while self.rounds < most_rounds and (target is None or len(self.found) < target):
            shown = [r["cand"] for r in top_candidates(score(self.means, self.golden), self.page, self.seen).collect()]
            if not shown:
                break
            right = [c for c in self.analyst(shown) if c in shown]
            wrong = [c for c in shown if c not in right]
            self.found += right
            self.seen += shown
            self.rounds += 1
            if self.feedback:
                self.golden = rocchio(self.golden, self.means, right, wrong)
        return self.found

    def expanded_rule(self) -> str:
        return self.task.expanded(self.found)

    def close(self) -> None:
        self.means.unpersist()
        self.matches.unpersist()


class Sessions:
    """The loop for several tasks at once: one plan and one small collect (a page for each task) a round, however many tasks there are."""

    def __init__(self, matches: DataFrame, tasks: dict[str, Task], analyst: Callable[[str, list[str]], Sequence[str]], page: int = 10, feedback: bool = True):
        self.tasks, self.analyst, self.page, self.feedback = tasks, analyst, page, feedback
        self.matches = matches.persist()
        units = unit_vectors(tfidf(self.matches, by=TASKS), TASKS)
        self.means, self.golden = mean_vectors(units, self.matches, TASKS).persist(), golden_vector(units, self.matches, TASKS).persist()
        self.found: dict[str, list[str]] = {t: [] for t in tasks}
        self.seen: dict[str, list[str]] = {t: [] for t in tasks}
        self.rounds = dict.fromkeys(tasks, 0)
        self.spark = matches.sparkSession

    def run(self, most_rounds: int = 3) -> dict[str, list[str]]:
        w = Window.partitionBy("task").orderBy(F.desc("score"), "cand")
        for _ in range(most_rounds):
            seen = self.spark.createDataFrame([(t, c) for t, cs in self.seen.items() for c in cs], "task string, cand string")
            pages = score(self.means, self.golden, by=TASKS).join(F.broadcast(seen), ["task", "cand"], "left_anti").withColumn("place", F.row_number().over(w)).where(F.col("place") <= self.page)
            shown: dict[str, list[str]] = {}
            for r in pages.orderBy("task", "place").select("task", "cand").collect():
                shown.setdefault(r["task"], []).append(r["cand"])
            rows = []
            for t, page in shown.items():
                right = {c for c in self.analyst(t, page)}
                rows += [(t, c, c in right) for c in page]
                self.found[t] += [c for c in page if c in right]
                self.seen[t] += page
                self.rounds[t] += 1
            if not rows:
                break
            if self.feedback:
                self.golden = rocchio_by_task(self.golden, self.means, self.spark.createDataFrame(rows, "task string, cand string, right boolean")).persist()
        return self.found

    def close(self) -> None:
        for df in (self.means, self.golden, self.matches):
            df.unpersist()
