"""The plain operators and functions around the methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rulegrove.functions.text import md5_rank_key, tokens
from rulegrove.functions.vector import cosine
from rulegrove.operators.joins import as_of, range_join, salted_join
from rulegrove.registry import query
from rulegrove.sources.tables import table as t


# ---- scans, projection, filters ----
query("scan_parquet", "select p_partkey, p_brand from part where p_size between 10 and 20")(lambda s, d: t(s, d, "part").where(F.col("p_size").between(10, 20)).select("p_partkey", "p_brand"))
query("scan_props", "select event_id, cast(json_extract_string(props, '$.k') as int) as k from events")(lambda s, d: t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
query("op_project", "select p_partkey, p_size * 2 as twice, upper(p_brand) as brand from part")(lambda s, d: t(s, d, "part").select("p_partkey", (F.col("p_size") * 2).alias("twice"), F.upper("p_brand").alias("brand")))
query("op_filter_regex", "select p_partkey from part where regexp_matches(p_name, '(red|blue) r')")(lambda s, d: t(s, d, "part").where(F.col("p_name").rlike("(red|blue) r")).select("p_partkey"))
query("op_filter_like", "select p_partkey from part where p_name like '%ring'")(lambda s, d: t(s, d, "part").where(F.col("p_name").like("%ring")).select("p_partkey"))
query("op_filter_in", "select o_orderkey from orders where o_orderpriority in ('1-URGENT', '2-HIGH')")(lambda s, d: t(s, d, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey"))
query("op_filter_between", "select o_orderkey from orders where o_totalprice between 1000 and 50000")(lambda s, d: t(s, d, "orders").where(F.col("o_totalprice").between(1000, 50000)).select("o_orderkey"))
query("op_filter_null", "select doc_id, nullif(lang, 'en') as other_lang from documents where nullif(lang, 'en') is not null")(lambda s, d: t(s, d, "documents").select("doc_id", F.nullif("lang", F.lit("en")).alias("other_lang")).where("other_lang is not null"))
query("op_case_when", "select p_partkey, case when p_size < 10 then 'small' when p_size < 30 then 'middle' else 'large' end as band from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("band")))

# ---- joins ----
C, O, N, R = (lambda s, d: t(s, d, "customer")), (lambda s, d: t(s, d, "orders")), (lambda s, d: t(s, d, "nation")), (lambda s, d: t(s, d, "region"))
query("op_join_inner", "select o_orderkey, c_name from orders join customer on o_custkey = c_custkey")(lambda s, d: O(s, d).join(C(s, d), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name"))
query("op_join_left", "select c_custkey, o_orderkey from customer left join orders on o_custkey = c_custkey and o_totalprice > 100000")(lambda s, d: C(s, d).join(O(s, d).where("o_totalprice > 100000"), F.col("o_custkey") == F.col("c_custkey"), "left").select("c_custkey", "o_orderkey"))
query("op_join_full", "select c_custkey, s_suppkey from customer full join supplier on c_custkey = s_suppkey")(lambda s, d: C(s, d).join(t(s, d, "supplier"), F.col("c_custkey") == F.col("s_suppkey"), "full").select("c_custkey", "s_suppkey"))
query("op_join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey)")(lambda s, d: C(s, d).join(O(s, d), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"))
query("op_join_anti", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")(lambda s, d: C(s, d).join(O(s, d), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"))
query("op_join_cross", "select n_name, r_name from nation, region")(lambda s, d: N(s, d).crossJoin(F.broadcast(R(s, d))).select("n_name", "r_name"))
query("op_join_theta", "select a.n_name as low, b.n_name as high from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")(lambda s, d: N(s, d).alias("a").join(N(s, d).alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("low"), F.col("b.n_name").alias("high")))
query("op_join_range", "select p_partkey, floor(p_retailprice / 100)::bigint as band from part")(lambda s, d: range_join(t(s, d, "part").select("p_partkey", "p_retailprice"), "p_retailprice", s.range(0, 100).select((F.col("id") * 100).cast("double").alias("low"), ((F.col("id") + 1) * 100).cast("double").alias("high"), F.col("id").alias("band")), "low", "high", 100.0).select("p_partkey", "band"))
AS_OF = "with v as (select r_regionkey as version, timestamp '2024-01-01' + to_days(cast(6 * r_regionkey as int)) as since from region) select event_id, version from events asof join v on ts >= since"
query("op_join_asof", AS_OF)(lambda s, d: as_of(t(s, d, "events").select("event_id", "ts"), "ts", R(s, d).select(F.col("r_regionkey").alias("version"), F.expr("timestamp_ntz'2024-01-01' + make_dt_interval(6 * r_regionkey)").alias("since")), "since", ["version"]).where("version is not null").select("event_id", "version"))
query("op_join_broadcast", "select c_custkey, n_name from customer join nation on c_nationkey = n_nationkey")(lambda s, d: C(s, d).join(F.broadcast(N(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
query("op_join_merge", "select l_orderkey, l_linenumber, o_orderdate::date::varchar as day from lineitem join orders on l_orderkey = o_orderkey")(lambda s, d: t(s, d, "lineitem").join(O(s, d).hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", F.col("o_orderdate").cast("date").cast("string").alias("day")))
query("op_join_salted", "select event_id, n from events join (select event_type, count(*) as n from events group by 1) using (event_type)")(lambda s, d: salted_join(t(s, d, "events").select("event_id", "event_type"), t(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n")), "event_type", 8).select("event_id", "n"))
query("op_join_self", "select a.item_id as a, b.item_id as b from benchmark a join benchmark b on length(a.text) = length(b.text) and a.item_id < b.item_id")(lambda s, d: t(s, d, "benchmark").alias("a").join(t(s, d, "benchmark").alias("b"), F.expr("length(a.text) = length(b.text) and a.item_id < b.item_id")).select(F.col("a.item_id").alias("a"), F.col("b.item_id").alias("b")))

# ---- aggregation ----
L = lambda s, d: t(s, d, "lineitem")
query("op_agg_basic", "select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 4) as quantity, round(avg(l_extendedprice), 4) as price, min(l_discount) as low, max(l_discount) as high from lineitem group by 1, 2")(lambda s, d: L(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("quantity"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.min("l_discount").alias("low"), F.max("l_discount").alias("high")))
query("op_agg_distinct", "select l_returnflag, count(distinct l_suppkey) as vendors, count(distinct l_partkey) as parts from lineitem group by 1")(lambda s, d: L(s, d).groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("vendors"), F.countDistinct("l_partkey").alias("parts")))
query("op_agg_filter", "select l_linestatus, count(*) filter (l_quantity > 25) as large from lineitem group by 1")(lambda s, d: L(s, d).groupBy("l_linestatus").agg(F.count_if(F.col("l_quantity") > 25).alias("large")))
query("op_agg_rollup", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")(lambda s, d: L(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
query("op_agg_cube", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")(lambda s, d: L(s, d).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
query("op_agg_grouping_sets", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus))")(lambda s, d: L(s, d).groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
query("op_agg_having", "select o_custkey, count(*) as n from orders group by 1 having count(*) > 10")(lambda s, d: O(s, d).groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 10"))
query("op_pivot", "select event_type, count(*) filter (day = 0) as d0, count(*) filter (day = 1) as d1, count(*) filter (day = 2) as d2 from (select event_type, user_id % 3 as day from events) group by 1")(lambda s, d: t(s, d, "events").select("event_type", F.concat(F.lit("d"), (F.col("user_id") % 3).cast("string")).alias("day")).groupBy("event_type").pivot("day", ["d0", "d1", "d2"]).agg(F.count("event_type")).na.fill(0))
query("op_collect", "select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by 1")(lambda s, d: N(s, d).groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_set("n_name")), ",").alias("names")))
query("op_max_by", "select o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) as largest from orders group by 1")(lambda s, d: O(s, d).groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("largest")))
query("op_percentile", "select l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) as median, round(quantile_cont(l_quantity, 0.9), 6) as p90 from lineitem group by 1")(lambda s, d: L(s, d).groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"), F.round(F.percentile("l_quantity", 0.9), 6).alias("p90")))
query("op_approx_distinct")(lambda s, d: L(s, d).groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts")))
query("op_stats", "select round(stddev_samp(l_quantity), 6) as sd, round(var_pop(l_quantity), 4) as var, round(corr(l_quantity, l_discount), 6) as corr from lineitem")(lambda s, d: L(s, d).agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("var"), F.round(F.corr("l_quantity", "l_discount"), 6).alias("corr")))

# ---- windows ----
by = lambda *o: W.partitionBy("o_custkey").orderBy(*o)
WIN = "window w as (partition by o_custkey order by o_orderdate, o_orderkey)"
query("op_win_rank", f"select o_orderkey, row_number() over w as rn, rank() over v as rk, dense_rank() over v as dr from orders {WIN}, v as (partition by o_custkey order by o_orderpriority)")(lambda s, d: O(s, d).select("o_orderkey", F.row_number().over(by("o_orderdate", "o_orderkey")).alias("rn"), F.rank().over(by("o_orderpriority")).alias("rk"), F.dense_rank().over(by("o_orderpriority")).alias("dr")))
query("op_win_ntile", f"select o_orderkey, ntile(4) over w as quarter from orders {WIN}")(lambda s, d: O(s, d).select("o_orderkey", F.ntile(4).over(by("o_orderdate", "o_orderkey")).alias("quarter")))
query("op_win_lag", f"select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey) over w as after from orders {WIN}")(lambda s, d: O(s, d).select("o_orderkey", F.lag("o_orderkey").over(by("o_orderdate", "o_orderkey")).alias("before"), F.lead("o_orderkey").over(by("o_orderdate", "o_orderkey")).alias("after")))
query("op_win_running", "select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding), 4) as total from orders")(lambda s, d: O(s, d).select("o_orderkey", F.round(F.sum("o_totalprice").over(by("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)), 4).alias("total")))
query("op_win_range", "select event_id, count(*) over (partition by user_id order by epoch(ts)::bigint range between 86400 preceding and current row) as n from events")(lambda s, d: t(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(F.rint(F.col("ts").cast("timestamp").cast("double")).cast("long")).rangeBetween(-86400, 0)).alias("n")))
query("op_win_moving", "select o_orderkey, round(avg(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row), 4) as mean3 from orders")(lambda s, d: O(s, d).select("o_orderkey", F.round(F.avg("o_totalprice").over(by("o_orderdate", "o_orderkey").rowsBetween(-2, 0)), 4).alias("mean3")))
query("op_win_first_last", f"select o_orderkey, first_value(o_orderkey) over w as first, last_value(o_orderkey) over w as last from orders {WIN}")(lambda s, d: O(s, d).select("o_orderkey", F.first("o_orderkey").over(by("o_orderdate", "o_orderkey")).alias("first"), F.last("o_orderkey").over(by("o_orderdate", "o_orderkey")).alias("last")))
query("op_win_percent", f"select o_orderkey, round(percent_rank() over w, 6) as pr from orders {WIN}")(lambda s, d: O(s, d).select("o_orderkey", F.round(F.percent_rank().over(by("o_orderdate", "o_orderkey")), 6).alias("pr")))

# ---- sort, top-k, sets ----
query("op_sort", "select c_custkey, c_acctbal from customer order by c_acctbal desc, c_custkey")(lambda s, d: C(s, d).select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey"))
query("op_topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")(lambda s, d: O(s, d).select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25))
query("op_topk_group", "select o_custkey, o_orderkey from orders qualify row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) <= 2")(lambda s, d: O(s, d).withColumn("rn", F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 2").select("o_custkey", "o_orderkey"))
query("op_limit_offset", "select o_orderkey from orders order by o_orderkey limit 10 offset 20")(lambda s, d: O(s, d).select("o_orderkey").orderBy("o_orderkey").offset(20).limit(10))
ckeys, okeys = (lambda s, d: C(s, d).select(F.col("c_custkey").alias("k"))), (lambda s, d: O(s, d).select(F.col("o_custkey").alias("k")))
for _name, _sql, _f in (
    ("op_union_all", "union all", lambda a, b: a.unionByName(b)), ("op_union", "union", lambda a, b: a.unionByName(b).distinct()), ("op_intersect", "intersect", lambda a, b: a.intersect(b)),
    ("op_except", "except", lambda a, b: a.subtract(b)), ("op_except_all", "except all", lambda a, b: b.exceptAll(a)),
):
    _left, _right = ("orders", "customer") if _name == "op_except_all" else ("customer", "orders")
    _k = {"customer": "c_custkey", "orders": "o_custkey"}
    query(_name, f"select {_k[_left]} as k from {_left} {_sql} select {_k[_right]} from {_right}")(lambda s, d, f=_f: f(ckeys(s, d), okeys(s, d)))

# ---- functions ----
query("fn_string", "select p_partkey, lower(p_brand) as low, trim('  ' || p_name || ' ') as trimmed, translate(p_name, 'aeiou', 'AEIOU') as vowels, replace(p_brand, '#', '-') as dashed, substr(p_name, 2, 3) as part, split_part(p_name, ' ', 2) as second, concat_ws('/', p_brand, p_type) as path, strpos(p_name, 'r')::int as place from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.lower("p_brand").alias("low"), F.trim(F.concat(F.lit("  "), "p_name", F.lit(" "))).alias("trimmed"), F.translate("p_name", "aeiou", "AEIOU").alias("vowels"), F.replace("p_brand", F.lit("#"), F.lit("-")).alias("dashed"), F.substring("p_name", 2, 3).alias("part"), F.split("p_name", " ")[1].alias("second"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.instr("p_name", "r").alias("place")))
query("fn_regex", r"select doc_id, regexp_extract(text, '([0-9]+)', 1) as number, len(regexp_extract_all(text, '[0-9]+', 0))::int as n, regexp_replace(left(text, 50), '[aeiou]+', '_', 'g') as masked from documents")(lambda s, d: t(s, d, "documents").select("doc_id", F.regexp_extract("text", "([0-9]+)", 1).alias("number"), F.size(F.regexp_extract_all("text", F.lit("([0-9]+)"), F.lit(1))).alias("n"), F.regexp_replace(F.substring("text", 1, 50), "[aeiou]+", "_").alias("masked")))
query("fn_regex_whole", r"select doc_id, regexp_extract(text, '([0-9]+)', 1) as number, len(regexp_extract_all(text, '[0-9]+', 0))::int as n, regexp_replace(text, '[aeiou]+', '_', 'g') as masked from documents")(lambda s, d: t(s, d, "documents").select("doc_id", F.regexp_extract("text", "([0-9]+)", 1).alias("number"), F.size(F.regexp_extract_all("text", F.lit("([0-9]+)"), F.lit(1))).alias("n"), F.regexp_replace("text", "[aeiou]+", "_").alias("masked")))
query("fn_levenshtein", "select p_partkey, levenshtein(p_name, 'red ring')::int as distance from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.levenshtein("p_name", F.lit("red ring")).alias("distance")))
query("fn_date", "select o_orderkey, date_trunc('month', o_orderdate)::date::varchar as month, quarter(o_orderdate)::int as quarter, month(o_orderdate)::int as m, date_diff('day', date '1992-01-01', o_orderdate::date)::int as days, (o_orderdate::date + 30)::date::varchar as later from orders")(lambda s, d: O(s, d).select("o_orderkey", F.trunc("o_orderdate", "month").cast("string").alias("month"), F.quarter("o_orderdate").alias("quarter"), F.month("o_orderdate").alias("m"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).alias("days"), F.date_add("o_orderdate", 30).cast("string").alias("later")))
query("fn_math", "select p_partkey, round(ln(p_retailprice), 6) as ln, round(sqrt(p_size), 6) as root, (p_partkey % 7)::bigint as m, greatest(p_size, 10)::int as hi, least(p_size, 10)::int as lo from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("ln"), F.round(F.sqrt("p_size"), 6).alias("root"), (F.col("p_partkey") % 7).cast("long").alias("m"), F.greatest("p_size", F.lit(10)).cast("int").alias("hi"), F.least("p_size", F.lit(10)).cast("int").alias("lo")))
W_ = r"regexp_extract_all(lower(text), '[\p{L}\p{N}]+', 0)"
query("fn_array", f"select item_id, array_to_string(list_sort(list_distinct(list_filter({W_}, lambda x: length(x) > 7))), ' ') as long_words, len(list_filter({W_}, lambda x: x = 'the'))::int as n_the, array_to_string({W_}[2:4], ' ') as some, list_has_any({W_}, ['the', 'und']) as has from benchmark")(
    lambda s, d: t(s, d, "benchmark").select("item_id", tokens(F.lower("text")).alias("w")).select("item_id", F.array_join(F.sort_array(F.array_distinct(F.filter("w", lambda x: F.length(x) > 7))), " ").alias("long_words"), F.size(F.filter("w", lambda x: x == "the")).alias("n_the"), F.array_join(F.slice("w", 2, 3), " ").alias("some"), F.arrays_overlap("w", F.array(F.lit("the"), F.lit("und"))).alias("has")))
query("fn_ngrams", f"select item_id, w[i] || ' ' || w[i + 1] as gram, count(*) as n from (select item_id, {W_} as w, unnest(range(1, len({W_}))) as i from benchmark) group by 1, 2")(
    lambda s, d: t(s, d, "benchmark").select("item_id", tokens(F.lower("text")).alias("w")).select("item_id", F.explode(F.zip_with(F.slice("w", 1, F.size("w") - 1), F.slice("w", 2, F.size("w")), lambda a, b: F.concat_ws(" ", a, b))).alias("gram")).groupBy("item_id", "gram").agg(F.count("*").alias("n")))
query("fn_posexplode", f"select item_id, unnest({W_}) as word, unnest(range(len({W_})))::int as pos from benchmark")(lambda s, d: t(s, d, "benchmark").select("item_id", F.posexplode(tokens(F.lower("text")))).select("item_id", F.col("col").alias("word"), "pos"))
query("fn_map", "select p_partkey, p_brand as brand, p_size > 10 as has_big from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.create_map(F.lit("brand"), "p_brand", F.lit("line"), "p_type").alias("m"), F.map_filter(F.create_map(F.lit("size"), "p_size"), lambda k, v: v > 10).alias("big")).select("p_partkey", F.col("m")["brand"].alias("brand"), F.map_contains_key("big", "size").alias("has_big")))
query("fn_json", "select event_id, json_extract_string(props, '$.k') as k from events")(lambda s, d: t(s, d, "events").select("event_id", F.get_json_object(F.to_json(F.from_json("props", "k int")), "$.k").alias("k")))
query("fn_struct", "select p_partkey, p_brand || '/' || p_type as path from part")(lambda s, d: t(s, d, "part").select("p_partkey", F.struct(F.col("p_brand").alias("b"), F.col("p_type").alias("t")).alias("s")).select("p_partkey", F.concat("s.b", F.lit("/"), "s.t").alias("path")))
query("fn_cosine", "select a.vec_id, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 5) as sim from embeddings a, embeddings b where b.vec_id = 0")(lambda s, d: t(s, d, "embeddings").select("vec_id", "embedding").join(F.broadcast(t(s, d, "embeddings").where("vec_id = 0").select(F.col("embedding").alias("probe")))).select("vec_id", F.round(cosine(F.col("embedding"), F.col("probe")), 5).alias("sim")))

# ---- subqueries, samples ----
query("op_scalar_subquery", "select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) from orders)")(lambda s, d: O(s, d).alias("o").join(F.broadcast(O(s, d).agg(F.avg("o_totalprice").alias("mean"))), F.col("o_totalprice") > F.col("mean")).select("o_orderkey"))


def _exists(s, d):
    O(s, d).createOrReplaceTempView("orders_x")
    C(s, d).createOrReplaceTempView("customer_x")
    return s.sql("select c_custkey from customer_x c where exists (select 1 from orders_x o where o.o_custkey = c.c_custkey and o.o_totalprice > 200000)")


query("op_exists", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")(_exists)
query("op_sample_md5", "select p_partkey from part order by md5(p_partkey::varchar || ':7'), p_partkey limit 50")(lambda s, d: t(s, d, "part").orderBy(md5_rank_key(F.col("p_partkey"), "7"), "p_partkey").limit(50).select("p_partkey"))
query("op_sample_stratified", "select p_partkey from part qualify row_number() over (partition by p_brand order by md5(p_partkey::varchar || ':7'), p_partkey) <= 3")(lambda s, d: t(s, d, "part").withColumn("rn", F.row_number().over(W.partitionBy("p_brand").orderBy(md5_rank_key(F.col("p_partkey"), "7"), "p_partkey"))).where("rn <= 3").select("p_partkey"))
