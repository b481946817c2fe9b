"""Rule packs of growing size, the census of a rule base, and the loop of developing one rule over a persisted index."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order, sub_sequences
from rulegrove.operators import execution as X
from rulegrove.queries.generation import combos
from rulegrove.queries.rules import index
from rulegrove.registry import query
from rulegrove.sources.tables import ITEMS_SQL, items

#: Rules of a pack by name, and how many of a hundred are white.
PACKS = {"100": 100, "1k": 1000, "20k": 20_000}
WHITE_SHARE = 74
#: Authors of a pack, and the rules that one writes in a day.
AUTHORS, A_DAY = 7, 40


def rule_pack(its: DataFrame, size: int) -> DataFrame:
    """The `size` sequences of two to four words that most titles of one type hold, as rules with polarity, author and day."""
    seqs = its.select("type", F.explode(sub_sequences(F.col("tokens"), 2, 4)).alias("words")).groupBy("type", "words").agg(F.count("*").alias("n"))
    text = F.array_join("words", " ")
    # the first `size` are taken before they are numbered, so the window without a key sees no more
    top = seqs.withColumn("text", text).orderBy(F.desc("n"), "type", "text").limit(size)
    ranked = top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n"), "type", "text")) - 1)
    polarity = F.when(F.col("rank") * 37 % 100 < WHITE_SHARE, "white").otherwise("black")
    author = F.concat(F.lit("analyst "), (F.col("rank") % AUTHORS).cast("string"))
    return ranked.select(F.concat_ws(">", "type", F.array_join("words", ".*")).alias("rule_id"), "type", "words", polarity.alias("polarity"), author.alias("author"), F.floor(F.col("rank") / (AUTHORS * A_DAY)).cast("int").alias("day"))


def pack_sql(size: int) -> str:
    return f"""with {ITEMS_SQL}, subs as ({combos()}), seqs as (select type, seq, array_to_string(seq, ' ') as text, count(*) as n from subs where len(seq) between 2 and 4 group by all),
ranked as (select *, row_number() over (order by n desc, type, text) - 1 as rank from seqs qualify row_number() over (order by n desc, type, text) <= {size}),
pack as (select type || '>' || array_to_string(seq, '.*') as rule_id, type, seq, case when rank * 37 % 100 < {WHITE_SHARE} then 'white' else 'black' end as polarity, 'analyst ' || rank % {AUTHORS} as author, (rank // {AUTHORS * A_DAY})::int as day from ranked),
dfs as (select w, count(*) as df from (select item_id, unnest(list_distinct(tokens)) as w from items) group by 1),
anchored as (select rule_id, arg_min(df, (df, w)) as df from (select rule_id, unnest(list_distinct(seq)) as w from pack) join dfs using (w) group by 1)"""


def pack_report(its: DataFrame, rules: DataFrame, touches: DataFrame | None = None) -> DataFrame:
    """By polarity: rules, pairs of rules and items, candidates by the rule index, touches, touched items."""
    anchored = X.anchors(rules, its)
    found = X.candidates(its, anchored).select("item_id", "rule_id", contains_in_order(F.col("tokens"), F.col("words")).alias("holds"))
    if touches is not None:
        found = touches.withColumn("holds", F.lit(True))
    per_rule = rules.select("rule_id", "polarity")
    counts = found.join(per_rule, "rule_id").groupBy("polarity").agg(F.count("*").alias("candidates"), F.count_if("holds").alias("touches"), F.countDistinct(F.when(F.col("holds"), F.col("item_id"))).alias("items"))
    n_items = its.agg(F.count("*").alias("n_items"))  # one row
    sizes = per_rule.groupBy("polarity").agg(F.count("*").alias("rules")).crossJoin(F.broadcast(n_items))
    return sizes.join(counts, "polarity", "left").select("polarity", "rules", (F.col("rules") * F.col("n_items")).alias("pairs"), *[F.coalesce(c, F.lit(0)).alias(c) for c in ("candidates", "touches", "items")])


for _name, _size in PACKS.items():
    _report = f"""{pack_sql(_size)}, t as (select distinct p.rule_id, polarity, item_id from pack p join subs s on s.seq = p.seq)
select polarity, rules, rules * (select count(*) from items) as pairs, coalesce(candidates, 0)::bigint as candidates, coalesce(touches, 0) as touches, coalesce(n, 0) as items from (select polarity, count(*) as rules, sum(df)::bigint as candidates from pack join anchored using (rule_id) group by 1)
left join (select polarity, count(*) as touches, count(distinct item_id) as n from t group by 1) using (polarity)"""
    query(f"wl_pack_{_name}", _report)(lambda s, d, n=_size: pack_report(items(s, d), rule_pack(items(s, d), n)))
    if _size <= 1000:
        # the nested loop makes every pair, so its candidates are its touches; it is left out for the largest pack
        query(f"wl_pack_{_name}_naive", f"select polarity, rules, pairs, touches as candidates, touches, items from ({_report})")(lambda s, d, n=_size: naive_report(items(s, d), rule_pack(items(s, d), n)))


def naive_report(its, rules):
    pattern = F.concat(F.lit("(^| )"), F.array_join("words", " (.* )?"), F.lit("( |$)"))
    return pack_report(its, rules, X.naive(its, rules.withColumn("pattern", pattern)))


# ---- census ----
query("rule_census", f"{pack_sql(1000)} select 'sequence' as kind, polarity, type, count(*) as rules, round(count(*) / (select count(*) from pack), 6) as share from pack group by polarity, type")(
    lambda s, d: census(rule_pack(items(s, d), 1000).withColumn("kind", F.lit("sequence"))))
query("rules_per_analyst_day", f"{pack_sql(1000)} select author, count(distinct day) as days, count(*) as rules, round(count(*) / count(distinct day), 4) as a_day from pack group by 1")(
    lambda s, d: rule_pack(items(s, d), 1000).groupBy("author").agg(F.countDistinct("day").alias("days"), F.count("*").alias("rules")).withColumn("a_day", F.round(F.col("rules") / F.col("days"), 4)))


def census(rules: DataFrame) -> DataFrame:
    """Rules by kind, polarity and type, with their share of all."""
    total = rules.agg(F.count("*").alias("all"))  # one row
    counts = rules.groupBy("kind", "polarity", "type").agg(F.count("*").alias("rules"))
    return counts.crossJoin(F.broadcast(total)).select("kind", "polarity", "type", "rules", F.round(F.col("rules") / F.col("all"), 6).alias("share"))


# ---- developing one rule ----
#: Ten edits of a rule for small rings, as an analyst might try them.
EDITS = ("ring", "small ring", "economy small ring", "small ring brand", "ring small", "small", "small ring size 7", "standard ring", "small brand 1", "ring brand ring")


@query("wl_rule_development", f"with {ITEMS_SQL} " + " union all ".join(f"select {k} as edit, '{e}' as words, count(*) filter (regexp_matches(' ' || title || ' ', ' {' (.* )?'.join(e.split())} ')) as hits from items" for k, e in enumerate(EDITS, 1)))
def rule_development(s, d):
    """Ten edits, each tried on the index that was written once: a trial opens the buckets of its own words."""
    bench = index(s, d)
    trials = [bench.try_words(e.split()).agg(F.count("*").alias("hits")).select(F.lit(k).alias("edit"), F.lit(e).alias("words"), "hits") for k, e in enumerate(EDITS, 1)]
    return reduce(DataFrame.union, trials)
