"""Rule generation from labelled titles, rule selection, and their SQL."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order, sub_sequences
from rulegrove.operators import mining as M
from rulegrove.operators import selection as S
from rulegrove.operators.rules import small
from rulegrove.registry import query
from rulegrove.sources.storage import written
from rulegrove.sources.tables import ITEMS_SQL, NOISY_SQL, NOUNS, items, noisy_items

SUPPORT, Q, ALPHA = 0.1, 3, 0.7


def combos() -> str:
    """All sub-sequences of 1..4 positions of a seven-token title."""
    out = []
    for n in range(1, 5):
        p = [f"p{k}" for k in range(n)]
        ranges = ", ".join(f"range(1, 8) r{k}({p[k]})" for k in range(n))
        rising = " and ".join(f"{a} < {b}" for a, b in zip(p, p[1:])) or "true"
        out.append(f"select item_id, type, [{', '.join(f'tokens[{x}]' for x in p)}] as seq from items, {ranges} where {rising} and {p[-1]} <= len(tokens)")
    return " union ".join(out)


MINED = f"""with {ITEMS_SQL}, subs as ({combos()}), sizes as (select type, count(*) as size from items group by 1),
mined as (select type, seq, count(*) as n, round(count(*) / any_value(size), 9) as support from subs join sizes using (type) group by type, seq having count(*) >= any_value(size) * {SUPPORT}),
rules as (select 'm:' || type || '>' || array_to_string(seq, '.*') as rule_id, type, seq, n, support from mined where len(seq) between 2 and 4),
conf as (select *, round(0.3::double * list_contains(seq, type)::int + 0.2::double * list_contains(seq, type)::int + 0.5::double * (support / max(support) over (partition by type)), 9) as conf from rules),
touch as (select distinct r.type, rule_id, item_id from rules r join subs s on r.type = s.type and r.seq = s.seq)"""

labelled = lambda s, d: items(s, d)
mined = lambda s, d: M.mine(labelled(s, d), support=SUPPORT)
rules = lambda s, d: M.to_rules(mined(s, d))


@dataclass(frozen=True)
class Mined:
    """Rules of a table of titles with their confidence, mined and written once, and what they touch. `equal` has equal titles as one."""

    titles: DataFrame
    equal: DataFrame
    sequences: DataFrame
    rules: DataFrame

    @classmethod
    def of(cls, titles, support):
        equal = M.equal_titles(titles)
        sequences = M.mine_titles(equal, support)
        return cls(titles, equal, sequences, written(M.confidence(M.to_rules(sequences))))

    @property
    def touched(self):
        """Titles by their own sub-sequences: so many rules share a first word that meeting by it would compare most titles with most rules. They meet by ids alone, which say type and words, as rules pass through the driver's memory to be broadcast."""
        subs = self.equal.select("title", "type", "tokens", "n", F.explode(sub_sequences(F.col("tokens"), 2, 4)).alias("seq"))
        return subs.withColumn("rule_id", M.rule_id()).join(small(self.rules.select("rule_id")), "rule_id", "left_semi")

    @property
    def touch(self):
        """(type, rule_id, item_id, n) with equal titles as one item that counts n times."""
        return self.touched.select("type", "rule_id", F.col("title").alias("item_id"), "n")

    @property
    def coverage(self):
        """(type, rule_id, item_id) of every title."""
        return M.each_title(self.titles.select("item_id", "type", "tokens"), self.touched, ["type", "tokens"], "rule_id").select("type", "rule_id", "item_id")

    def greedy(self, q):
        return S.select_greedy(self.touch, self.rules, q)

    def tiered(self, q):
        return S.select_tiered(self.touch, self.rules, q, ALPHA)

    def marginal(self, q):
        return S.select_marginal(self.touch, self.rules, q)


some = lambda s, d: Mined.of(labelled(s, d), SUPPORT)
whole = lambda s, d: Mined.of(labelled(s, d), WHOLE_SUPPORT)
text = lambda df: df.withColumn("seq", F.array_join("seq", " "))
SEQ = "array_to_string(seq, ' ') as seq"

query("gen_tokens", rf"with {ITEMS_SQL} select item_id, array_to_string(list_filter(regexp_extract_all(translate(lower(title), '0', ''), '[\p{{L}}\p{{N}}]+', 0), lambda w: w not in ('size', 'brand')), ' ') as tokens from items")(lambda s, d: M.prepare(items(s, d), ("size", "brand"), "0").withColumn("tokens", F.array_join("tokens", " ")))
query("gen_contains", f"with {ITEMS_SQL} select item_id from items where regexp_matches(' ' || title || ' ', ' small (.* )?ring (.* )?2 ')")(lambda s, d: items(s, d).where(contains_in_order(F.col("tokens"), F.array(*map(F.lit, ("small", "ring", "2"))))).select("item_id"))
query("gen_frequent_sequences", f"{MINED} select type, {SEQ}, n, support from mined")(lambda s, d: text(mined(s, d)))
query("gen_enumerated", f"{MINED} select type, {SEQ}, n, support from mined")(lambda s, d: text(M.mine_by_enumeration(labelled(s, d), support=SUPPORT)))
query("gen_rules_len24", f"{MINED} select rule_id, type, {SEQ}, n, support from rules")(lambda s, d: text(rules(s, d)))
query("gen_prefixspan", f"{MINED} select {SEQ}, n from mined where type = 'ring'")(lambda s, d: text(M.mine_prefixspan(labelled(s, d), "ring", support=SUPPORT)))
query("gen_maximal", f"{MINED} select a.type, array_to_string(a.seq, ' ') as seq from mined a where not exists (select 1 from mined b where b.type = a.type and len(b.seq) = len(a.seq) + 1 and list_contains([list_filter(b.seq, lambda x, i: i <> k) for k in range(1, len(b.seq) + 1)], a.seq))")(lambda s, d: text(M.maximal_only(mined(s, d)).select("type", "seq")))
query("gen_confidence", f"{MINED} select rule_id, round(conf, 6) as conf from conf")(lambda s, d: M.confidence(rules(s, d)).select("rule_id", F.round("conf", 6).alias("conf")))
query("gen_coverage", f"{MINED} select type, rule_id, item_id from touch")(lambda s, d: M.coverage(rules(s, d), labelled(s, d)))


def greedy_sql(pool: str, q: int, tag: str, start: str) -> str:
    """q unrolled steps; each takes, for every type, the rule with the largest product over titles not in `start` or covered before."""
    out, covered = [], [start] if start else []
    for k in range(1, q + 1):
        gone = " ".join(f"and not exists (select 1 from {c} c where c.type = t.type and c.item_id = t.item_id)" for c in covered)
        out.append(f"{tag}{k} as (select type, rule_id, {k} as step, new as gain from (select t.type, t.rule_id, p.conf, count(*) as new from touch t join {pool} p on p.rule_id = t.rule_id where true {gone} group by all) qualify row_number() over (partition by type order by new * greatest(conf, 1e-9) desc, new desc, conf desc, rule_id) = 1)")
        out.append(f"{tag}c{k} as (select distinct t.type, t.item_id from touch t join {tag}{k} using (type, rule_id))")
        covered.append(f"{tag}c{k}")
    return ", ".join(out)


def union_sql(tag: str, q: int) -> str:
    return " union all ".join(f"select type, rule_id, step, gain from {tag}{k}" for k in range(1, q + 1))


GREEDY = f"{MINED}, {greedy_sql('conf', Q, 'g', '')}, picked as ({union_sql('g', Q)})"
TIERED = f"""{MINED}, high as (select * from conf where conf >= {ALPHA}), low as (select * from conf where conf < {ALPHA}), {greedy_sql('high', Q, 'h', '')}, hs as ({union_sql('h', Q)}),
hcov as (select distinct t.type, t.item_id from touch t join hs using (type, rule_id)), {greedy_sql('low', Q, 'l', 'hcov')}, ls as ({union_sql('l', Q)}), nh as (select type, count(*) as n from hs group by 1),
picked as (select type, rule_id, step, gain, 'high' as tier from hs union all select ls.type, rule_id, step + coalesce(n, 0), gain, 'low' from ls left join nh on nh.type = ls.type where step + coalesce(n, 0) <= {Q})"""


def marginal_sql(q: int) -> str:
    """q unrolled steps on the sum of best confidences; b0 is what no rule has covered."""
    out = ["b0 as (select type, item_id, 0.0::double as best from touch where false)"]
    for k in range(1, q + 1):
        out.append(f"m{k} as (select type, rule_id, {k} as step, gain, conf from (select t.type, t.rule_id, c.conf, round(sum(greatest(0, c.conf - coalesce(b.best, 0))), 9) as value, count(*) filter (b.best is null) as gain from touch t join conf c on c.rule_id = t.rule_id left join b{k - 1} b on b.type = t.type and b.item_id = t.item_id group by all) where value > 0 qualify row_number() over (partition by type order by value desc, conf desc, rule_id) = 1)")
        out.append(f"b{k} as (select type, item_id, max(best) as best from (select * from b{k - 1} union all select t.type, t.item_id, m.conf from touch t join m{k} m on m.rule_id = t.rule_id) group by 1, 2)")
    return ", ".join(out)


query("gen_select_greedy", f"{GREEDY} select type, rule_id, step::int as pick, gain from picked")(lambda s, d: some(s, d).greedy(Q).drop("tier"))
query("gen_select_tiered", f"{TIERED} select type, rule_id, step::int as pick, gain, tier from picked")(lambda s, d: some(s, d).tiered(Q))
query("gen_select_marginal", f"{MINED}, {marginal_sql(Q)} select type, rule_id, step::int as pick, gain, 'all' as tier from ({union_sql('m', Q)})")(lambda s, d: some(s, d).marginal(Q))
query("gen_objective", f"{GREEDY}, best as (select t.type, item_id, max(conf) as best from touch t join picked p using (type, rule_id) join conf c on c.rule_id = t.rule_id group by 1, 2) select type, round(sum(best), 6) as objective, count(*) as covered from best group by 1")(lambda s, d: objective(some(s, d), Q))
for _by in ("conf", "support"):
    query(f"gen_topq_{'confidence' if _by == 'conf' else _by}", f"{MINED} select type, rule_id, row_number() over (partition by type order by {_by} desc, rule_id)::int as pick from conf qualify row_number() over (partition by type order by {_by} desc, rule_id) <= 5")(lambda s, d, by=_by: S.select_topq(some(s, d).rules, 5, by))
query("gen_review_queue", f"{TIERED}, n as (select rule_id, count(*) as impact from touch group by 1) select type, rule_id, tier, impact from picked join n using (rule_id)")(lambda s, d: review(some(s, d), Q))
COUNTS = "select (select count(*) from mined) as mined, (select count(*) from rules) as rules, count(*) filter (tier = 'high') as high, count(*) filter (tier = 'low') as low, count(distinct type) as types from picked"
query("gen_tier_counts", f"{TIERED} {COUNTS}")(lambda s, d: tier_counts(some(s, d), Q))


def mined_sql(source: str) -> str:
    """The views of mining and tiered selection over another table of titles, to stand behind other views."""
    return TIERED.removeprefix(f"with {ITEMS_SQL}, ").replace("from items, range", f"from {source}, range").replace("count(*) as size from items", f"count(*) as size from {source}")


def objective(m: Mined, q):
    return S.objective(m.greedy(q), m.touch, m.rules)


def review(m: Mined, q):
    return S.review_queue(m.tiered(q), m.touch)


def tier_counts(m: Mined, q):
    """How many sequences are mined, are rules, and are chosen in either tier."""
    picked = m.tiered(q).agg(F.count_if(F.expr("tier = 'high'")).alias("high"), F.count_if(F.expr("tier = 'low'")).alias("low"), F.countDistinct("type").alias("types"))
    sizes = m.sequences.agg(F.count("*").alias("mined")).crossJoin(m.rules.agg(F.count("*").alias("rules")))  # one row each
    return sizes.crossJoin(picked)


TIER_TOUCH = "tt as (select p.tier, i.item_id, i.type as truth, p.type from picked p join rules r using (rule_id), items i where regexp_matches(' ' || i.title || ' ', ' ' || array_to_string(r.seq, ' (.* )?') || ' '))"


def tier_touches(s, d, m: Mined, q, found=items):
    """(tier, item_id, truth, type) of every touch that a chosen rule has on all titles, or on those `found`."""
    chosen = written(S.selected_rules(m.tiered(q), m.rules).select(F.col("type").alias("given"), "tier", "seq"))
    titles = found(s, d).select("item_id", F.col("type").alias("truth"), "tokens")
    hits = M.spread(titles.select("tokens").distinct()).select("tokens", F.explode(sub_sequences(F.col("tokens"), 2, 4)).alias("seq")).join(small(chosen), "seq").select("tokens", F.struct("tier", "given").alias("hit"))
    return M.each_title(titles, hits, ["tokens"], "hit").select("hit.tier", "item_id", "truth", F.col("hit.given").alias("type"))


def precision_by_tier(touches):
    return touches.groupBy("tier").agg(F.count("*").alias("touches"), F.round(F.count_if(F.expr("truth = type")) / F.count("*"), 6).alias("precision"))


query("gen_precision_by_tier", f"{TIERED}, {TIER_TOUCH} select tier, count(*) as touches, round(count(*) filter (truth = type) / count(*), 6) as precision from tt group by 1")(lambda s, d: precision_by_tier(tier_touches(s, d, some(s, d), Q)))
SAMPLE = 200
query("gen_precision_by_tier_sampled", f"{TIERED}, {NOISY_SQL}, {TIER_TOUCH}, u as (select distinct tier, tt.item_id, tt.type, label from tt join noisy using (item_id) qualify dense_rank() over (partition by tier order by md5(tt.item_id::varchar || ':' || tt.type || ':tier'), tt.item_id, tt.type) <= {SAMPLE}) select tier, count(*) as n, count(*) filter (label = type) as k, round(count(*) filter (label = type) / count(*), 6) as precision from u group by 1")(
    lambda s, d: sampled_precision(s, d, some(s, d), Q))


def sampled_precision(s, d, m: Mined, q):
    """Precision of each tier on a repeatable sample of what it touches, judged by labels of which a tenth are wrong."""
    touched = tier_touches(s, d, m, q).select("tier", "item_id", "type").distinct()
    w = Window.partitionBy("tier").orderBy(F.md5(F.concat_ws(":", F.col("item_id").cast("string"), "type", F.lit("tier"))), "item_id", "type")
    sample = touched.withColumn("place", F.row_number().over(w)).where(F.col("place") <= SAMPLE)
    verdicts = sample.join(noisy_items(s, d).select("item_id", "label"), "item_id")
    return verdicts.groupBy("tier").agg(F.count("*").alias("n"), F.count_if(F.expr("label = type")).alias("k"), F.round(F.count_if(F.expr("label = type")) / F.count("*"), 6).alias("precision"))


#: Before: two hand-written nouns; after: the confident mined rules as well. Measured on titles whose id is divisible by 5.
query("gen_decline_reduction", f"{TIERED}, {TIER_TOUCH}, held as (select item_id, type from items where item_id % 5 = 0), b as (select count(*) as n from held where type not in ('ring', 'rod')), a as (select count(*) as n from held h where type not in ('ring', 'rod') and not exists (select 1 from tt where tier = 'high' and tt.item_id = h.item_id)) select b.n as before, a.n as after, round(1 - a.n / nullif(b.n, 0), 6) as reduction from a, b")(
    lambda s, d: decline_reduction(s, d, some(s, d), Q))


def decline_reduction(s, d, m: Mined, q):
    declined = lambda s, d: items(s, d).where("item_id % 5 = 0 and type not in ('ring', 'rod')")
    held = declined(s, d).select("item_id")
    saved = tier_touches(s, d, m, q, declined).where("tier = 'high'").select("item_id").distinct()
    counts = held.join(saved.withColumn("hit", F.lit(1)), "item_id", "left").agg(F.count("*").alias("before"), F.count_if(F.expr("hit is null")).alias("after"))
    return counts.withColumn("reduction", F.round(1 - F.col("after") / F.nullif("before", F.lit(0)), 6))


query("gen_noisy_confidence", f"with {ITEMS_SQL}, noisy as (select type, case when item_id % 10 = 3 then ['anvil','bolt','gear','gizmo','plate','ring','rod','widget'][list_position(['anvil','bolt','gear','gizmo','plate','ring','rod','widget'], type) % 8 + 1] else type end as label from items) select type, round(count(*) filter (label = type) / count(*), 6) as precision from noisy group by 1")(
    lambda s, d: noisy_items(s, d).groupBy("type").agg(F.round(F.count_if(F.expr("label = type")) / F.count("*"), 6).alias("precision")))


# ---- the whole job: the published support and number of rules, every type ----
#: The queries above are cut so that DuckDB can unroll the steps of selection; these are not. Mining has SQL here, too.
WHOLE_SUPPORT, WHOLE_Q = 0.001, 500
WHOLE_MINED = MINED.replace(f"any_value(size) * {SUPPORT})", f"any_value(size) * {WHOLE_SUPPORT})")

def every_prefixspan(s, d):
    found = [M.mine_prefixspan(labelled(s, d), t, support=WHOLE_SUPPORT).withColumn("type", F.lit(t)) for t in NOUNS]
    return text(reduce(lambda a, b: a.unionByName(b), found)).select("type", "seq", "n")


query("gen_whole_frequent_sequences", f"{WHOLE_MINED} select type, {SEQ}, n, support from mined")(lambda s, d: text(M.mine(labelled(s, d), support=WHOLE_SUPPORT)))
query("gen_whole_enumerated", f"{WHOLE_MINED} select type, {SEQ}, n, support from mined")(lambda s, d: text(M.mine_by_enumeration(labelled(s, d), support=WHOLE_SUPPORT)))
query("gen_whole_prefixspan", f"{WHOLE_MINED} select type, {SEQ}, n from mined")(every_prefixspan)
query("gen_whole_rules_len24", f"{WHOLE_MINED} select rule_id, type, {SEQ}, n, support from rules")(lambda s, d: text(M.to_rules(M.mine(labelled(s, d), support=WHOLE_SUPPORT))))
query("gen_whole_maximal")(lambda s, d: text(M.maximal_only(M.mine(labelled(s, d), support=WHOLE_SUPPORT)).select("type", "seq")))
query("gen_whole_confidence", f"{WHOLE_MINED} select rule_id, round(conf, 6) as conf from conf")(lambda s, d: whole(s, d).rules.select("rule_id", F.round("conf", 6).alias("conf")))
query("gen_whole_coverage", f"{WHOLE_MINED} select type, rule_id, item_id from touch")(lambda s, d: whole(s, d).coverage)
query("gen_whole_select_greedy")(lambda s, d: whole(s, d).greedy(WHOLE_Q).drop("tier"))
query("gen_whole_select_tiered")(lambda s, d: whole(s, d).tiered(WHOLE_Q))
query("gen_whole_select_marginal")(lambda s, d: whole(s, d).marginal(WHOLE_Q))
query("gen_whole_objective")(lambda s, d: objective(whole(s, d), WHOLE_Q))
for _by in ("conf", "support"):
    query(f"gen_whole_topq_{'confidence' if _by == 'conf' else _by}", f"{WHOLE_MINED} select type, rule_id, row_number() over (partition by type order by {_by} desc, rule_id)::int as pick from conf qualify row_number() over (partition by type order by {_by} desc, rule_id) <= {WHOLE_Q}")(lambda s, d, by=_by: S.select_topq(whole(s, d).rules, WHOLE_Q, by))
query("gen_whole_review_queue")(lambda s, d: review(whole(s, d), WHOLE_Q))
query("gen_whole_tier_counts")(lambda s, d: tier_counts(whole(s, d), WHOLE_Q))
query("gen_whole_precision_by_tier")(lambda s, d: precision_by_tier(tier_touches(s, d, whole(s, d), WHOLE_Q)))
query("gen_whole_precision_by_tier_sampled")(lambda s, d: sampled_precision(s, d, whole(s, d), WHOLE_Q))
query("gen_whole_decline_reduction")(lambda s, d: decline_reduction(s, d, whole(s, d), WHOLE_Q))
