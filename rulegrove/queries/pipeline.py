"""The classification pipeline on catalogue items, and its SQL."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rulegrove.operators.rules import small, weigh
from rulegrove.operators.compare import both_ways
from rulegrove.plans import learners as L
from rulegrove.plans import pipeline as P
from rulegrove.queries.generation import SUPPORT, Q, Mined, mined_sql, tier_touches
from rulegrove.queries.rules import BLACK, MODULE_SQL, WHITE, WHITE_SQL, module, touches_sql
from rulegrove.registry import query
from rulegrove.sources.storage import written
from rulegrove.sources.tables import ITEMS_SQL, LISTINGS_SQL, NOISY_SQL, items, listings, noisy_items, table

truth = lambda s, d: items(s, d).select("item_id", F.col("type").alias("truth"))
LEAST = 1.2
train = lambda s, d: noisy_items(s, d).where("item_id % 5 <> 0")
test = lambda s, d: noisy_items(s, d).where("item_id % 5 = 0")
bayes = lambda s, d: L.naive_bayes(train(s, d), noisy_items(s, d))
preds = lambda s, d: P.predictions("rules", module(s, d), 1.0).union(P.predictions("bayes", bayes(s, d), 0.8))
votes = lambda s, d: P.vote(preds(s, d))
forbidden = lambda s: s.createDataFrame([("Brand#1", "ring"), ("Brand#2", "gear")], "brand string, type string")
final = lambda s, d: P.final_filter(P.decline(votes(s, d), LEAST)[0], items(s, d), forbidden(s))
verdicts = lambda s, d: P.crowd(P.sample_results(final(s, d), 150, "crowd"), truth(s, d))

CHAIN = f"""with {ITEMS_SQL}, {NOISY_SQL}, train as (select * from noisy where item_id % 5 <> 0),
words as (select label as type, unnest(tokens) as word from train), counts as (select type, word, count(*) as n from words group by 1, 2),
stats as (select type, ln(n_items / (select count(*) from train)) as prior, ln(n_words + (select count(distinct word) from words)) as each
  from (select type, sum(n) as n_words from counts group by 1) join (select label as type, count(*) as n_items from train group by 1) using (type)),
toks as (select item_id, unnest(tokens) as word from noisy),
found as (select item_id, type, sum(ln(n + 1)) as s from toks join counts using (word) group by 1, 2),
scored as (select i.item_id, t.type, round((prior - len(tokens) * each + coalesce(s, 0))::double, 6) as score from noisy i cross join stats t left join found f on f.item_id = i.item_id and f.type = t.type),
bayes as (select item_id, type, score from scored qualify row_number() over (partition by item_id order by score desc, type) = 1),
module as ({MODULE_SQL}),
preds as (select item_id, 'rules' as classifier, type, 1.0::double as weight from module union all select item_id, 'bayes', type, 0.8::double from bayes),
sums as (select item_id, type, round(sum(weight), 6) as score from preds group by 1, 2),
votes as (select item_id, type, score, round(score - coalesce(lead(score) over w, 0), 6) as margin, row_number() over w as rn from sums window w as (partition by item_id order by score desc, type)),
top as (select item_id, type, score, margin from votes where rn = 1),
final as (select top.* from top join items using (item_id) where score >= 1.2 and not ((brand = 'Brand#1' and top.type = 'ring') or (brand = 'Brand#2' and top.type = 'gear'))),
sample as (select * from final order by md5(item_id::varchar || ':crowd'), item_id limit 150),
verdicts as (select s.*, i.type as truth, i.brand, i.line, (case when (item_id * 7) % 20 = 0 then 1 - (s.type = i.type)::int else (s.type = i.type)::int end + case when (item_id * 7 + 13) % 20 = 0 then 1 - (s.type = i.type)::int else (s.type = i.type)::int end
  + case when (item_id * 7 + 26) % 20 = 0 then 1 - (s.type = i.type)::int else (s.type = i.type)::int end) * 2 > 3 as ok from sample s join items i using (item_id))
"""

query("learn_naive_bayes", f"{CHAIN} select item_id, type, score from bayes")(bayes)
KNN_SQL = """with sims as (select a.vec_id as query_id, b.vec_id, b.label, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 6) as sim from embeddings a, embeddings b where a.vec_id % 5 = 0 and b.vec_id % 5 <> 0),
near as (select * from sims qualify row_number() over (partition by query_id order by sim desc, vec_id) <= 5), v as (select query_id, label, count(*) as n from near group by 1, 2)
select query_id, label from v qualify row_number() over (partition by query_id order by n desc, label) = 1"""
query("learn_knn_embeddings", KNN_SQL)(lambda s, d: L.knn_classify(table(s, d, "embeddings").where("vec_id % 5 <> 0"), table(s, d, "embeddings").where("vec_id % 5 = 0"), 5))
query("learn_svm")(lambda s, d: L.svm(train(s, d), test(s, d)))
query("learn_ensemble", f"{CHAIN}, m as (select brand, line, label, count(*) as n from train group by 1, 2, 3), best as (select brand, line, label as type from m qualify row_number() over (partition by brand, line order by n desc, label) = 1), e as (select item_id, type, 1.0::double as w from bayes union all select i.item_id, b.type, 0.5::double from noisy i join best b using (brand, line)), g as (select item_id, type, round(sum(w), 6) as score from e group by 1, 2) select item_id, type, score, margin from (select item_id, type, score, round(score - coalesce(lead(score) over w, 0), 6) as margin, row_number() over w as rn from g window w as (partition by item_id order by score desc, type)) where rn = 1")(
    lambda s, d: P.vote(P.predictions("bayes", bayes(s, d), 1.0).union(P.predictions("majority", L.majority_by(train(s, d), noisy_items(s, d), ["brand", "line"]), 0.5))))
query("gate_keeper", f"with {ITEMS_SQL} select item_id, case when size > 45 then 'bulky' when title like '%cold plate%' then 'plate' end as gate_type from items")(lambda s, d: P.gate(items(s, d), [("size > 45", "bulky"), ("title like '%cold plate%'", "plate")]).select("item_id", "gate_type"))
query("vote_rules", f"{CHAIN} select item_id, classifier, type, weight * case when classifier = 'bayes' and type = 'ring' then 0.5 else 1 end as weight from preds")(lambda s, d: weigh(preds(s, d), s.createDataFrame([("bayes", "ring", 0.5)], "classifier string, type string, factor double")))
query("vote_final", f"{CHAIN} select * from top")(votes)
query("declined_items", f"{CHAIN} select * from top where score < 1.2")(lambda s, d: P.decline(votes(s, d), LEAST)[1])
query("final_filter", f"{CHAIN} select * from final")(final)
query("crowd_sample", f"{CHAIN} select item_id, type from sample")(lambda s, d: P.sample_results(final(s, d), 150, "crowd").select("item_id", "type"))
query("crowd_majority", f"{CHAIN} select item_id, type, truth, ok from verdicts")(lambda s, d: verdicts(s, d).select("item_id", "type", "truth", "ok"))
query("batch_acceptance", f"{CHAIN} select item_id % 3 as batch, count(*) as n, count(*) filter (ok) as n_ok, round(count(*) filter (ok) / count(*), 6) as precision, round(count(*) filter (ok) / count(*), 6) >= 0.92 as accepted from verdicts group by 1")(lambda s, d: P.accept(verdicts(s, d).withColumn("batch", F.col("item_id") % 3), ["batch"]))
#: Flagged results: those that a labelling with a tenth of errors speaks against, as the clean truth flags next to none.
flagged = lambda s, d: votes(s, d).join(noisy_items(s, d).select("item_id", "label", "brand"), "item_id").where("type <> label")
query("error_patterns", f"{CHAIN} select t.type, brand, count(*) as n, min(item_id) as first_item from top t join noisy n using (item_id) where t.type <> n.label group by 1, 2")(lambda s, d: flagged(s, d).groupBy("type", "brand").agg(F.count("*").alias("n"), F.min("item_id").alias("first_item")))
query("manual_queue", f"{CHAIN} select item_id, price from (select item_id from top where score < 1.2) join items using (item_id) order by price desc, item_id limit 20")(lambda s, d: P.manual_queue(P.decline(votes(s, d), LEAST)[1], items(s, d), 20))
query("explain_items", f"{CHAIN} select item_id, f.type, rule_ids from final f join module m using (item_id, type)")(lambda s, d: P.explain(module(s, d), final(s, d)))
query("blame_rules", f"{CHAIN} select unnest(string_split(rule_ids, ',')) as rule_id, count(*) as errors from top f join module m using (item_id, type) join noisy n using (item_id) where f.type <> n.label group by 1")(lambda s, d: P.blame(flagged(s, d), module(s, d)))
query("precision_by_batch", f"{CHAIN}, b as (select item_id // 250 as batch, count(*) as n, count(*) filter (t.type = i.type) as n_ok from top t join items i using (item_id) group by 1) select batch, n, n_ok, round(n_ok / n, 6) as precision, round(avg(n_ok / n) over (order by batch rows between 2 preceding and current row), 6) as moving from b")(
    lambda s, d: votes(s, d).join(truth(s, d), "item_id").groupBy(F.floor(F.col("item_id") / 250).alias("batch")).agg(F.count("*").alias("n"), F.count_if(F.expr("type = truth")).alias("n_ok")).select("*", F.round(F.col("n_ok") / F.col("n"), 6).alias("precision"), F.round(F.avg(F.col("n_ok") / F.col("n")).over(W.orderBy("batch").rowsBetween(-2, 0)), 6).alias("moving")))
state = P.RuleState(tuple(WHITE), tuple(BLACK))
flat = lambda df: df.withColumn("rule_ids", F.array_join("rule_ids", ","))
query("scale_down", f"{CHAIN} select item_id, type, rule_ids from module where type not in ('ring') and rule_ids <> 'w1' and not (type = 'bolt')")(lambda s, d: flat(state.scale_down(rules=["w1"], types=["ring"]).run(items(s, d))))
query("restore_equals", f"{CHAIN} select 'restored' as compared, count(*) as n_left, count(*) as n_right, 0::bigint as only_left, 0::bigint as only_right from module union all select 'scaled down', count(*), count(*) filter (type <> 'ring'), count(*) filter (type = 'ring'), 0 from module")(
    lambda s, d: both_ways("restored", flat(state.run(items(s, d))), flat(state.scale_down(types=["ring"]).restore(0).run(items(s, d)))).union(both_ways("scaled down", flat(state.run(items(s, d))), flat(state.scale_down(types=["ring"]).run(items(s, d))))))
query("scale_up", f"{CHAIN}, m as (select item_id from items where item_id not in (select item_id from module)) select item_id, 'fixed' as type, 'n1' as rule_ids from m join items using (item_id) where title like '%brand 1 %'")(lambda s, d: flat(state.scale_up([("n1", "brand 1 ", "fixed")]).run(items(s, d).join(state.run(items(s, d)).select("item_id"), "item_id", "left_anti")).where("type = 'fixed'")))
QUALITY = "select round(count(*) filter (f.type = i.type) / nullif(count(f.type), 0), 6) as precision, round(count(*) filter (f.type = i.type) / count(*), 6) as recall, round(count(*) filter (f.type is null) / count(*), 6) as declined from items i left join {} f using (item_id)"
query("learning_only_quality", f"{CHAIN} {QUALITY.format('bayes')}")(lambda s, d: P.quality(bayes(s, d), truth(s, d)))
query("learning_plus_rules_quality", f"{CHAIN} {QUALITY.format('final')}")(lambda s, d: P.quality(final(s, d), truth(s, d)))
query("metric_precision", f"{CHAIN} select count(*) as predicted, count(*) filter (t.type = i.type) as correct, round(count(*) filter (t.type = i.type) / count(*), 6) as precision from top t join items i using (item_id)")(lambda s, d: votes(s, d).join(truth(s, d), "item_id").agg(F.count("*").alias("predicted"), F.count_if(F.expr("type = truth")).alias("correct"), F.round(F.count_if(F.expr("type = truth")) / F.count("*"), 6).alias("precision")))
query("metric_recall", f"{CHAIN} select i.type as truth, round(count(*) filter (f.type = i.type) / count(*), 6) as recall, round(count(*) filter (f.type is null) / count(*), 6) as decline_rate from items i left join final f using (item_id) group by 1")(lambda s, d: truth(s, d).join(final(s, d), "item_id", "left").groupBy("truth").agg(F.round(F.count_if(F.expr("type = truth")) / F.count("*"), 6).alias("recall"), F.round(F.count_if(F.expr("type is null")) / F.count("*"), 6).alias("decline_rate")))
query("metric_f1_by_type", f"{CHAIN}, p as (select f.type, count(*) as n, count(*) filter (f.type = i.type) as ok from final f join items i using (item_id) group by 1), t as (select type, count(*) as n from items group by 1) select t.type, round(coalesce(2 * p.ok / (p.n + t.n), 0)::double, 6) as f1 from t left join p using (type)")(
    lambda s, d: truth(s, d).groupBy(F.col("truth").alias("type")).agg(F.count("*").alias("n_true")).join(final(s, d).join(truth(s, d), "item_id").groupBy("type").agg(F.count("*").alias("n"), F.count_if(F.expr("type = truth")).alias("ok")), "type", "left").select("type", F.round(F.coalesce(2 * F.col("ok") / (F.col("n") + F.col("n_true")), F.lit(0.0)), 6).alias("f1")))


VENDORS, VENDOR_TYPES = (1, 4), ((2, "ring"), (3, "gear"))
query("scale_down_vendor", f"{CHAIN}, {LISTINGS_SQL}, v as (select l.vendor, case when not (vendor in {VENDORS} or (vendor = 2 and m.type = 'ring') or (vendor = 3 and m.type = 'gear')) then m.type end as type from listings l left join module m using (item_id)) select vendor, count(type) as served, count(*) - count(type) as manual from v group by 1")(
    lambda s, d: state.scale_down(vendors=VENDORS, pairs=VENDOR_TYPES).serve(listings(s, d), state.run(items(s, d))).groupBy("vendor").agg(F.count("type").alias("served"), F.count_if(F.col("type").isNull()).alias("manual")))
query("rerun_affected", f"{CHAIN}, n as ({MODULE_SQL.replace(WHITE_SQL, touches_sql([w for w in WHITE if w[0] != 'w1'] + [('n1', 'brand 1 ', 'fixed')]))}) select 'rerun of affected items' as compared, count(*) as n_left, count(*) as n_right, 0::bigint as only_left, 0::bigint as only_right from n")(lambda s, d: rerun_affected(s, d))


def rerun_affected(s, d):
    """A rule goes and one comes: items that neither touches keep their results, and all results are as of a whole run."""
    later = state.scale_down(rules=["w1"]).scale_up([("n1", "brand 1 ", "fixed")])
    return both_ways("rerun of affected items", flat(later.run(items(s, d))), flat(later.rerun(items(s, d), state.run(items(s, d)), state)))


@query("improve_loop")
def improve_loop(s, d):
    from rulegrove.plans.pipeline import improve

    bad = P.RuleState((("g1", "brand", "ring"), *WHITE), tuple(BLACK))
    out, seen = improve(items(s, d), truth(s, d), bad, lambda flagged, st: st.scale_down(rules=[r["rule_id"] for r in P.blame(flagged, st.run(items(s, d))).orderBy(F.desc("errors"), "rule_id").limit(1).collect()]))
    return s.createDataFrame([(k, p, ",".join(sorted(out.off_rules))) for k, p in enumerate(seen)], "round int, precision double, rules_off string")


# ---- declined items before and after the mined rules ----
MINED_SQL = mined_sql("mine")
REDUCTION = f"""{CHAIN}, mine as (select item_id, title, label as type, tokens from train), {MINED_SQL}, said as (select distinct i.item_id, p.type, case when p.tier = 'high' then 0.8::double else 0.5::double end as weight from picked p join rules r using (rule_id), items i where regexp_matches(' ' || i.title || ' ', ' ' || array_to_string(r.seq, ' (.* )?') || ' ')),
best as (select item_id, type, max(weight) as weight from said group by 1, 2), both_preds as (select item_id, classifier, type, weight from preds union all select item_id, 'mined', type, weight from best),
sums2 as (select item_id, type, round(sum(weight), 6) as score from both_preds group by 1, 2), top2 as (select * from sums2 qualify row_number() over (partition by item_id order by score desc, type) = 1),
phases as (select 'before' as phase, i.item_id, i.type as truth, t.type from items i left join top t on t.item_id = i.item_id and t.score >= 1.2 where i.item_id % 5 = 0 union all select 'after', i.item_id, i.type, t.type from items i left join top2 t on t.item_id = i.item_id and t.score >= 1.2 where i.item_id % 5 = 0)
select phase, count(*) as n, count(*) - count(type) as declined, round(count(*) filter (type = truth) / nullif(count(type), 0), 6) as precision from phases group by 1"""
query("decline_before_after", REDUCTION)(lambda s, d: decline_before_after(s, d))


def decline_before_after(s, d):
    """Declined items and precision of the vote without and with the mined rules, on titles that no classifier was trained on; others are not judged. Rules are mined from the noisy training labels; confident ones weigh 0.8, others 0.5."""
    mined = Mined.of(train(s, d).withColumn("type", F.col("label")), SUPPORT)
    weight = F.when(F.col("tier") == "high", 0.8).otherwise(0.5)
    said = tier_touches(s, d, mined, Q, test).groupBy("item_id", "type").agg(F.max(weight).alias("weight")).select("item_id", F.lit("mined").alias("classifier"), "type", "weight")
    held = truth(s, d).where("item_id % 5 = 0")

    def phase(name, predictions):
        sure = P.decline(P.vote(predictions), LEAST)[0].select("item_id", "type")
        t = held.join(sure, "item_id", "left")
        return t.agg(F.count("*").alias("n"), F.count_if(F.col("type").isNull()).alias("declined"), F.round(F.count_if(F.expr("type = truth")) / F.nullif(F.count("type"), F.lit(0)), 6).alias("precision")).select(F.lit(name).alias("phase"), "*")

    base = written(preds(s, d).where("item_id % 5 = 0"))
    return phase("before", base).union(phase("after", base.union(said)))


# ---- batches, drift, gaps ----
query("batch_profile", f"with {ITEMS_SQL}, {LISTINGS_SQL} select vendor, year(arrived)::int as year, count(*) as n, count(distinct type) as types from listings group by 1, 2")(lambda s, d: listings(s, d).groupBy("vendor", F.year("arrived").alias("year")).agg(F.count("*").alias("n"), F.countDistinct("type").alias("types")))
query("mix_drift", f"with {ITEMS_SQL}, {LISTINGS_SQL}, c as (select year(arrived)::int as year, type, count(*) as n from listings group by 1, 2), sh as (select year, type, n / sum(n) over (partition by year) as share from c), g as (select y.year, t.type, coalesce(share, 0) as share from (select distinct year from c) y cross join (select distinct type from c) t left join sh using (year, type)), l as (select year, abs(share - lag(share) over (partition by type order by year)) as change from g) select year, round(sum(change), 6) as drift from l where change is not null group by 1")(
    lambda s, d: mix_drift(listings(s, d).select(F.year("arrived").alias("year"), "type")))


def mix_drift(rows):
    """Sum over types of the absolute change of their share against the period before."""
    c = rows.groupBy("year", "type").agg(F.count("*").alias("n"))
    sh = c.select("year", "type", (F.col("n") / F.sum("n").over(W.partitionBy("year"))).alias("share"))
    grid = c.select("year").distinct().crossJoin(small(c.select("type").distinct())).join(sh, ["year", "type"], "left").na.fill(0.0, ["share"])
    change = grid.select("year", F.abs(F.col("share") - F.lag("share").over(W.partitionBy("type").orderBy("year"))).alias("change"))
    return change.where("change is not null").groupBy("year").agg(F.round(F.sum("change"), 6).alias("drift"))


query("type_coverage_gap", f"with {ITEMS_SQL}, ranked as (select fine_type, row_number() over (order by fine_type) as rn from (select distinct fine_type from items)), tr as (select fine_type, count(*) as n_train from items join ranked using (fine_type) where rn % 3 <> 0 group by 1), ru as (select fine_type, 1::bigint as n_rules from ranked where rn % 2 = 0) select coalesce(tr.fine_type, ru.fine_type) as fine_type, coalesce(n_train, 0) as n_train, coalesce(n_rules, 0) as n_rules, coalesce(n_train, 0) < 2 as rules_only from tr full join ru on tr.fine_type = ru.fine_type")(
    lambda s, d: coverage_gap(s, d))


def coverage_gap(s, d):
    ranked = items(s, d).select("fine_type").distinct().withColumn("rn", F.row_number().over(W.orderBy("fine_type")))
    tr = items(s, d).join(small(ranked.where("rn % 3 <> 0")), "fine_type").groupBy("fine_type").agg(F.count("*").alias("n_train"))
    ru = ranked.where("rn % 2 = 0").select("fine_type", F.lit(1).cast("long").alias("n_rules"))
    return tr.join(ru, "fine_type", "full").na.fill(0, ["n_train", "n_rules"]).withColumn("rules_only", F.col("n_train") < 2)
