"""Workloads over whole listings: the steady state by batch, and a vendor's change of words with its repair."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from rulegrove.plans import pipeline as P
from rulegrove.queries.pipeline import CHAIN, final
from rulegrove.queries.rules import BLACK, WHITE, touches_sql
from rulegrove.registry import query
from rulegrove.sources.tables import ITEMS_SQL, LISTINGS_SQL, items, listings, table

STEADY_SQL = f"""{CHAIN}, {LISTINGS_SQL}, b as (select vendor, strftime(arrived, '%Y-%m') as month, count(*) as n, count(f.type) as predicted, count(*) filter (f.type = l.type) as correct
from listings l left join final f on f.item_id = l.item_id group by 1, 2)
select vendor, month, n, predicted, correct, round(correct / nullif(predicted, 0), 6) as precision, coalesce(round(correct / nullif(predicted, 0), 6) >= 0.92, false) as accepted from b"""


@query("wl_steady_state", STEADY_SQL)
def steady_state(s, d):
    """Every batch (vendor and month) of listings with its precision and whether it passes the floor."""
    found = final(s, d).select("item_id", F.col("type").alias("found"))
    batches = listings(s, d).join(found, "item_id", "left").groupBy("vendor", F.date_format("arrived", "yyyy-MM").alias("month"))
    counts = batches.agg(F.count("*").alias("n"), F.count("found").alias("predicted"), F.count_if(F.expr("found = type")).alias("correct"))
    precision = F.round(F.col("correct") / F.nullif("predicted", F.lit(0)), 6)
    return counts.withColumn("precision", precision).withColumn("accepted", F.coalesce(precision >= P.FLOOR, F.lit(False)))


#: Every seventh vendor calls a ring a rod hoop: the rod rules are misled until rules for the new words are there.
OLD, NEW = "ring", "rod hoop"
NEW_WHITE, NEW_BLACK = ("n1", NEW, "ring"), ("n2", NEW, "rod")


def shocked_items(s, d):
    """Items as vendors of either kind list them, with the number of listings; item_id tells the kinds apart."""
    seen = table(s, d, "lineitem").groupBy(F.col("l_partkey").alias("item_id"), (F.col("l_suppkey") % 7 == 0).cast("int").alias("shocked")).agg(F.count("*").alias("weight"))
    title = F.when(F.col("shocked") == 1, F.replace("title", F.lit(OLD), F.lit(NEW))).otherwise(F.col("title"))
    return items(s, d).join(seen, "item_id").select((F.col("item_id") * 2 + F.col("shocked")).alias("item_id"), title.alias("title"), F.col("type").alias("truth"), "weight")


def phase_sql(name: str, white, black, off: str = "") -> str:
    return f"""select '{name}' as phase, (select sum(weight)::bigint from items) as n, sum(weight)::bigint as predicted, (sum(weight) filter (m.type = items.type))::bigint as correct from
(select distinct w.item_id, w.type from ({touches_sql(white)}) w where w.type <> '{off}' and not exists (select 1 from ({touches_sql(black)}) b where b.item_id = w.item_id and b.type = w.type)) m join items using (item_id)"""


SHOCK_SQL = f"""with {ITEMS_SQL.replace("items as", "plain as", 1)}, seen as (select l_partkey as item_id, (l_suppkey % 7 = 0)::int as shocked, count(*) as weight from lineitem group by 1, 2),
items as (select p.item_id * 2 + shocked as item_id, case when shocked = 1 then replace(title, '{OLD}', '{NEW}') else title end as title, type, weight from plain p join seen using (item_id)),
phases as ({phase_sql("1 shock", WHITE, BLACK)} union all {phase_sql("2 scaled down", WHITE, BLACK, "rod")} union all {phase_sql("3 repaired", [*WHITE, NEW_WHITE], [*BLACK, NEW_BLACK])})
select phase, n, predicted, correct, round(correct / predicted, 6) as precision, round(correct / n, 6) as recall from phases"""


@query("wl_vendor_shock", SHOCK_SQL)
def vendor_shock(s, d):
    """Precision and recall over listings after the change of words, with the misled type off, and with it on again beside new rules."""
    its = shocked_items(s, d)
    start = P.RuleState(tuple(WHITE), tuple(BLACK))
    phases = [("1 shock", start), ("2 scaled down", start.scale_down(types=["rod"])), ("3 repaired", P.RuleState((*WHITE, NEW_WHITE), (*BLACK, NEW_BLACK)))]
    found = reduce(lambda a, b: a.union(b), [st.run(its).select("item_id", "type", F.lit(name).alias("phase")) for name, st in phases])
    counts = found.join(its.drop("title"), "item_id").groupBy("phase").agg(F.sum("weight").alias("predicted"), F.sum(F.when(F.expr("type = truth"), F.col("weight"))).alias("correct"))
    total = its.agg(F.sum("weight").alias("n"))  # one row
    return counts.crossJoin(F.broadcast(total)).select("phase", "n", "predicted", "correct", F.round(F.col("correct") / F.col("predicted"), 6).alias("precision"), F.round(F.col("correct") / F.col("n"), 6).alias("recall"))
