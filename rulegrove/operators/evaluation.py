"""How precise rules are, for a budget of labels. touch is (rule_id, item_id); verdicts are (item_id, ok)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.functions.text import md5_rank_key


def on_validation(touch: DataFrame, validation: DataFrame) -> DataFrame:
    """(rule_id, n, k, precision) on one shared set of (item_id, rule type) truths; null where a rule touches none of it."""
    rows = touch.join(validation, "item_id", "left")
    return rows.groupBy("rule_id").agg(F.count("truth").alias("n"), F.count_if(F.col("truth") == F.col("type")).alias("k")).withColumn("precision", F.round(F.col("k") / F.nullif("n", F.lit(0)), 6))


def head_tail(touch: DataFrame, evaluated: DataFrame, buckets: int = 4) -> DataFrame:
    """Share of rules that a validation set could evaluate, by size of coverage."""
    sizes = touch.groupBy("rule_id").agg(F.count("*").alias("size"))
    ranked = sizes.withColumn("bucket", F.ntile(buckets).over(Window.orderBy("size", "rule_id")))
    return ranked.join(evaluated.select("rule_id", "n"), "rule_id", "left").groupBy("bucket").agg(F.count("*").alias("rules"), F.round(F.count_if(F.col("n") > 0) / F.count("*"), 6).alias("evaluated"))


def own_samples(touch: DataFrame, n: int, seed: str) -> DataFrame:
    """n touched items of each rule, in the order of a digest."""
    w = Window.partitionBy("rule_id").orderBy(md5_rank_key(F.col("item_id"), seed), "item_id")
    return touch.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= n).drop("rn")


def precision_of(samples: DataFrame, verdicts: DataFrame) -> DataFrame:
    return samples.join(verdicts, ["rule_id", "item_id"]).groupBy("rule_id").agg(F.count("*").alias("n"), F.count_if("ok").alias("k")).withColumn("precision", F.round(F.col("k") / F.col("n"), 6))


def shared_sample(touch: DataFrame, n: int, seed: str, most_rounds: int = 50) -> DataFrame:
    """Items to label so that each rule has n of them or all it touches, those that serve most rules in need first.

    Items touched by the same rules are a cell; each round takes from the cells
    that most needy rules share, for every group of cells whose rules are not yet
    served, until no rule is in need.
    """
    cells = touch.groupBy("item_id").agg(F.sort_array(F.collect_set("rule_id")).alias("rules"))
    cells = cells.withColumn("cell", F.md5(F.array_join("rules", ","))).withColumn("rn", F.row_number().over(Window.partitionBy("cell").orderBy(md5_rank_key(F.col("item_id"), seed), "item_id")))
    sizes = cells.groupBy("cell", "rules").agg(F.count("*").alias("size"))
    # a rule is served by the first cells, in the order below, that together hold n of its items: only cells that some rule may need reach the driver, n a rule at most
    w = Window.partitionBy("rule").orderBy(F.desc(F.size("rules")), "cell").rowsBetween(Window.unboundedPreceding, -1)
    ranked = sizes.select("cell", "rules", "size", F.explode("rules").alias("rule")).withColumn("before", F.coalesce(F.sum("size").over(w), F.lit(0)))
    useful = ranked.where(F.col("before") < n).select("cell", "rules", "size").distinct()
    summary = useful.collect() if most_rounds else []
    need: dict[str, int] = {}
    for c in summary:
        for r in c["rules"]:
            need[r] = need.get(r, 0) + c["size"]
    need = {r: min(n, x) for r, x in need.items()}
    take: list[tuple[str, int]] = []
    for c in sorted(summary, key=lambda c: (-len(c["rules"]), c["cell"])):
        wanted = min(c["size"], max(need[r] for r in c["rules"]))
        if wanted > 0:
            take.append((c["cell"], wanted))
            for r in c["rules"]:
                need[r] = max(0, need[r] - wanted)
    chosen = touch.sparkSession.createDataFrame(take, "cell string, take int")
    return cells.join(chosen, "cell").where("rn <= take").select("item_id", "cell", "rules")


def poststratified(touch: DataFrame, sample: DataFrame) -> DataFrame:
    """(rule_id, precision) without the bias of sampling in intersections: each cell's precision weighs its share of the rule.

    sample is (item_id, ok); cells without a label are left out and told in `seen`.
    """
    cells = touch.groupBy("item_id").agg(F.array_join(F.sort_array(F.collect_set("rule_id")), ",").alias("cell"))
    rows = touch.join(cells, "item_id")
    size = rows.groupBy("rule_id", "cell").agg(F.count("*").alias("size"))
    seen = sample.join(cells, "item_id").groupBy("cell").agg(F.avg(F.col("ok").cast("double")).alias("p"))
    parts = size.join(seen, "cell", "left")
    known = F.when(F.col("p").isNotNull(), F.col("size"))
    return parts.groupBy("rule_id").agg(F.round(F.sum(F.col("p") * F.col("size")) / F.sum(known), 6).alias("precision"), F.round(F.coalesce(F.sum(known), F.lit(0)) / F.sum("size"), 6).alias("seen"))


def impact_plan(touch: DataFrame, cost: int, budget: int) -> DataFrame:
    """Rules that apply to most items, as far as the budget goes at `cost` labels a rule."""
    w = Window.orderBy(F.desc("impact"), "rule_id").rowsBetween(Window.unboundedPreceding, 0)
    n = touch.groupBy("rule_id").agg(F.count("*").alias("impact"))
    return n.withColumn("spent", F.sum(F.least(F.col("impact"), F.lit(cost))).over(w)).where(F.col("spent") <= budget)


def impact_alerts(touch_by_period: DataFrame, evaluated: DataFrame, threshold: int) -> DataFrame:
    """(rule_id, period, total) where an un-evaluated rule's running touches first reach the threshold."""
    n = touch_by_period.groupBy("rule_id", "period").agg(F.count("*").alias("n")).join(evaluated.select("rule_id"), "rule_id", "left_anti")
    w = Window.partitionBy("rule_id").orderBy("period").rowsBetween(Window.unboundedPreceding, 0)
    run = n.withColumn("total", F.sum("n").over(w))
    return run.where((F.col("total") >= threshold) & (F.col("total") - F.col("n") < threshold)).select("rule_id", "period", "total")


def wilson(k: Column, n: Column, z: float = 1.96, population: Column | None = None) -> tuple[Column, Column]:
    """Bounds of a share; with a population the variance shrinks as the sample nears it."""
    p = k / n
    zz = z * z * (F.greatest((population - n) / F.greatest(population - 1, F.lit(1)), F.lit(0.0)) if population is not None else F.lit(1.0))
    mid, wide = (p + zz / (2 * n)) / (1 + zz / n), F.sqrt(zz) * F.sqrt(p * (1 - p) / n + zz / (4 * n * n)) / (1 + zz / n)
    return F.round(mid - wide, 6), F.round(mid + wide, 6)
