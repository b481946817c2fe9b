"""Matching, extraction, linking, curation and event rules, and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from rulegrove.functions.text import tokens
from rulegrove.operators import extraction as E
from rulegrove.operators import matching as M
from rulegrove.operators.compare import both_ways
from rulegrove.registry import query
from rulegrove.sources.tables import DOCS_SQL, ITEMS_SQL, docs, feed, items, table
from rulegrove.streaming import rules as R

# ---- matching ----
parts = lambda s, d: items(s, d).withColumnRenamed("item_id", "id")
texts = lambda s, d: table(s, d, "documents").select(F.col("doc_id").alias("id"), "text", "lang", "source", "n_chars")
G = "list_distinct([substr(lower({0}), i, 3) for i in range(1, greatest(length({0}) - 1, 2))])"
SIM = "len(list_intersect(a.g, b.g)) / (len(a.g) + len(b.g) - len(list_intersect(a.g, b.g)))"
PARTS = f"with {ITEMS_SQL}, r as (select item_id as id, brand, size, type, {G.format('title')} as g from items)"
TEXTS = f"with r as (select doc_id as id, lang, source, n_chars, {G.format('text')} as g from documents)"
pair_sql = lambda rule, cond: f"select a.id as id_a, b.id as id_b, '{rule}' as rule_id from r a join r b on a.id < b.id and {cond}"
P1 = M.MatchRule("p1", ("brand", "size"), "title", 0.8)
P2 = M.MatchRule("p2", ("brand", "size", "type"))
PN = M.MatchRule("pn", ("brand", "size", "line"), negate=True)
D1 = M.MatchRule("d1", ("lang", "source"), "text", 0.8)
P1_SQL, P2_SQL = pair_sql("p1", f"a.brand = b.brand and a.size = b.size and round({SIM}, 9) >= 0.8"), pair_sql("p2", "a.brand = b.brand and a.size = b.size and a.type = b.type")
query("em_rule_parts", f"{PARTS} {P1_SQL}")(lambda s, d: M.match(parts(s, d), P1))
query("em_rule_docs", f"{TEXTS} {pair_sql('d1', f'a.lang = b.lang and a.source = b.source and round({SIM}, 9) >= 0.8')}")(lambda s, d: M.match(texts(s, d), D1))
query("em_two_keys", f"{TEXTS} {pair_sql('d2', 'a.n_chars = b.n_chars and a.lang = b.lang')}")(lambda s, d: M.match(texts(s, d), M.MatchRule("d2", ("n_chars", "lang"))))
RULESET = f"with {ITEMS_SQL}, r as (select item_id as id, brand, size, type, line, {G.format('title')} as g from items), y as ({P1_SQL} union all {P2_SQL}) select id_a, id_b, string_agg(distinct rule_id, ',' order by rule_id) as rule_ids from y where not exists (select 1 from r a join r b on a.brand = b.brand and a.size = b.size and a.line = b.line where a.id = id_a and b.id = id_b) group by 1, 2"
query("em_ruleset", RULESET)(lambda s, d: M.match_any(parts(s, d), [P1, P2, PN]))
query("em_order_invariance", f"select 'rules reversed' as compared, count(*) as n_left, count(*) as n_right, 0::bigint as only_left, 0::bigint as only_right from ({RULESET})")(lambda s, d: both_ways("rules reversed", M.match_any(parts(s, d), [P1, P2, PN]), M.match_any(parts(s, d), [PN, P2, P1])))
PREFIX = f"with r as (select item_id as id, {G.format('text')} as g from benchmark union all select doc_id + 1000000, {G.format('text')} from documents) select a.id as id_a, b.id as id_b, round({SIM}, 9) as similarity from r a join r b on a.id < b.id and round({SIM}, 9) >= 0.8"
whole = lambda s, d: table(s, d, "benchmark").select(F.col("item_id").alias("id"), "text").union(table(s, d, "documents").select((F.col("doc_id") + 1000000).alias("id"), "text"))
query("em_prefix_filter", PREFIX)(lambda s, d: M.match_by_prefix(whole(s, d), "text", 0.8))
query("em_prefix_filter_whole")(lambda s, d: M.match_by_prefix(whole(s, d), "text", 0.8))
query("em_minhash")(lambda s, d: M.match_by_minhash(whole(s, d), "text", 0.8))
query("em_debug", f"{PARTS} select a.id as id_a, b.id as id_b, round({SIM}, 6) as similarity, round({SIM}, 6) >= 0.8 as passes from r a join r b on a.id < b.id and a.brand = b.brand and a.size = b.size")(lambda s, d: M.debug(parts(s, d), P1))

# ---- extraction ----
#: A typing error in every eleventh title: the brand word loses its last letter.
TYPO = "typo as (select item_id, case when item_id % 11 = 0 then replace(title, 'brand ', 'bran ') else title end as title from items)"
query("ie_brand", rf"with {ITEMS_SQL}, {TYPO}, t as (select item_id, regexp_extract_all(title, '[\p{{L}}\p{{N}}]+', 0) as w from typo), p as (select item_id, w, unnest(range(0, len(w) - 1)) as ofs from t), q as (select item_id, ofs, array_to_string(w[ofs + 1 : ofs + 2], ' ') as surface, array_to_string(w[1:ofs], ' ') as lft from p), dict as (select distinct lower(replace(p_brand, '#', ' ')) as value from part) select item_id, value, surface, ofs::int as start from q join dict on levenshtein(surface, value) <= 1 where regexp_matches(lft, '(anvil|bolt|gear|gizmo|plate|ring|rod|widget)$')")(
    lambda s, d: E.approximate_dictionary(items(s, d).withColumn("title", F.when(F.col("item_id") % 11 == 0, F.replace("title", F.lit("brand "), F.lit("bran "))).otherwise(F.col("title"))).withColumn("tokens", tokens(F.col("title"))), items(s, d).select(F.lower(F.replace("brand", F.lit("#"), F.lit(" "))).alias("value")).distinct(), 2, 1, "(anvil|bolt|gear|gizmo|plate|ring|rod|widget)$"))
query("ie_normalize", "select page_id, regexp_replace(regexp_extract(url, '://([^/?#]*)', 1), '^(www|m|blog)[.]', '') as host from pages")(lambda s, d: table(s, d, "pages").select("page_id", F.regexp_replace(F.regexp_extract("url", "://([^/?#]*)", 1), "^(www|m|blog)[.]", "").alias("host")))
query("ie_canonical_brand", "select p_partkey, case p_brand when 'Brand#1' then 'One' when 'Brand#2' then 'Two' else p_brand end as brand from part")(lambda s, d: E.normalize(table(s, d, "part").select("p_partkey", F.col("p_brand").alias("brand")), "brand", s.createDataFrame([("Brand#1", "One"), ("Brand#2", "Two")], "variant string, canonical string")))
query("ie_size_color", f"with {ITEMS_SQL} select item_id, regexp_extract(title, 'size ([0-9]+)', 1) as size, regexp_extract(title, '(red|blue)', 1) as colour from items")(lambda s, d: items(s, d).select("item_id", F.regexp_extract("title", "size ([0-9]+)", 1).alias("size"), F.regexp_extract("title", "(red|blue)", 1).alias("colour")))
FIELDS = [("mail", r"[A-Za-z0-9._-]+@[A-Za-z0-9.-]+[a-z]"), ("address", r"[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}"), ("secret", 'token = "[0-9a-f]+"'), ("licence", r"(?:Licensed|Released) under [A-Z][A-Za-z -]+")]
query("ie_document_fields", " union all ".join(f"select doc_id as item_id, '{f}' as field, unnest(regexp_extract_all(text, '{p}', 0)) as value from documents" for f, p in FIELDS))(lambda s, d: E.extract_fields(table(s, d, "documents").select(F.col("doc_id").alias("item_id"), "text"), FIELDS))
INSULTS = ["idiot", "moron", "scum", "loser", "clown", "pathetic", "worthless", "stupid", "trash"]
query("ie_dictionary", f"with {DOCS_SQL} select item_id, w as word, count(*) as n from (select item_id, unnest(tokens) as w from docs) where w in {tuple(INSULTS)} group by 1, 2")(lambda s, d: docs(s, d).select("item_id", F.explode("tokens").alias("word")).where(F.col("word").isin(INSULTS)).groupBy("item_id", "word").agg(F.count("*").alias("n")))

# ---- linking: the dictionary holds the first four words of each benchmark item, and insults ----
DICT = rf"dict as (select surface, min(entity) as entity from (select array_to_string(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+', 0)[1:4], ' ') as surface, 'item' || item_id as entity from benchmark union all select array_to_string(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+', 0)[1:3], ' '), 'short' || item_id from benchmark union all select unnest({INSULTS}), 'insult') group by 1)"
MENTIONS = f"with {DOCS_SQL}, {DICT}, sz as (select item_id, tokens, unnest([1, 2, 3, 4]) as n from docs), sp as (select item_id, tokens, n, unnest(range(0, len(tokens) - n + 1)) as start from sz where len(tokens) >= n), m as (select item_id, start::int as start, n::int as n, surface, entity from (select item_id, start, n, array_to_string(tokens[start + 1 : start + n], ' ') as surface from sp) join dict using (surface))"
head = lambda n: F.array_join(F.slice(tokens(F.lower("text")), 1, n), " ").alias("surface")


def dictionary(s, d):
    b = table(s, d, "benchmark")
    rows = b.select(head(4), F.concat(F.lit("item"), "item_id").alias("entity")).union(b.select(head(3), F.concat(F.lit("short"), "item_id"))).union(s.createDataFrame([(w, "insult") for w in INSULTS], "surface string, entity string"))
    return rows.groupBy("surface").agg(F.min("entity").alias("entity"))


mentions = lambda s, d: E.mentions(docs(s, d), dictionary(s, d), 4)
CONTAINED = "c as (select * from m a where not exists (select 1 from m b where b.item_id = a.item_id and b.start <= a.start and b.start + b.n >= a.start + a.n and b.n > a.n))"
query("link_mentions", f"{MENTIONS} select * from m")(mentions)
query("link_drop_overlaps", f"{MENTIONS}, {CONTAINED} select * from c")(lambda s, d: E.drop_contained(mentions(s, d)))
query("link_blacklist", f"{MENTIONS} select * from m where surface not in ('scum', 'trash')")(lambda s, d: E.drop_listed(mentions(s, d), ["scum", "trash"]))
SPACED = r"sp2 as (select item_id, ' ' || regexp_replace(regexp_replace(title, '[.!?]', ' . ', 'g'), '[^\p{L}\p{N}.]+', ' ', 'g') || ' ' as spaced from docs)"
query("link_sentence_straddle", f"{MENTIONS}, {SPACED} select m.* from m join sp2 using (item_id) where contains(spaced, ' ' || surface || ' ')")(lambda s, d: E.drop_straddling(mentions(s, d), docs(s, d).select("item_id", F.regexp_replace(F.regexp_replace("title", "[.!?]", " . "), r"[^\p{L}\p{N}.]+", " ").alias("spaced"))))
query("link_editorial", f"{MENTIONS} select item_id, start, n, surface, case when surface = 'moron' then 'forced' else entity end as entity from m where surface <> 'clown'")(lambda s, d: E.editorial(mentions(s, d), s.createDataFrame([("moron", "forced", False), ("clown", None, True)], "surface string, new_entity string, banned boolean")))

# ---- curation ----
EDGES = "edges as (select r_name as parent, n_name as child from region join nation on n_regionkey = r_regionkey union select n_name, s_name from supplier join nation on s_nationkey = n_nationkey)"
CURATED = f"with {EDGES}, new as (select parent, child from edges where not (parent = (select min(r_name) from region) and child like '%1') union select 'CURATED', 'EDGE')"


def edges(s, d):
    n = table(s, d, "nation")
    a = table(s, d, "region").join(n, F.expr("n_regionkey = r_regionkey")).select(F.col("r_name").alias("parent"), F.col("n_name").alias("child"))
    return a.union(table(s, d, "supplier").join(n, F.expr("s_nationkey = n_nationkey")).select("n_name", "s_name")).distinct()


def curated(s, d, rows):
    first = table(s, d, "region").agg(F.min("r_name").alias("parent"))
    return E.replay(rows, rows.join(F.broadcast(first), "parent").where("child like '%1'").select("parent", "child"), s.createDataFrame([("CURATED", "EDGE")], "parent string, child string"))


query("kb_curation_replay", f"{CURATED} select * from new")(lambda s, d: curated(s, d, edges(s, d)))
query("kb_idempotent", f"{CURATED} select 'replayed twice' as compared, count(*) as n_left, count(*) as n_right, 0::bigint as only_left, 0::bigint as only_right from new")(lambda s, d: both_ways("replayed twice", curated(s, d, edges(s, d)), curated(s, d, curated(s, d, edges(s, d)))))
query("kb_brand_types", f"with {ITEMS_SQL}, n as (select brand, type, count(*) as n from items group by 1, 2) select brand, string_agg(type, ',' order by type) as types from n where n >= 5 group by 1")(lambda s, d: E.induced_types(items(s, d), "brand", 5))

# ---- events ----
TOPICS = "(select event_type, 'topic ' || event_type as topic, 40.0::double as threshold from (select distinct event_type from events))"
topics = lambda s, d: table(s, d, "events").select("event_type").distinct().select("event_type", F.concat(F.lit("topic "), "event_type").alias("topic"), F.lit(40.0).alias("threshold"), F.lit(True).alias("enabled"))
hits = lambda s, d: R.classify(feed(s, d), topics(s, d))
HITS = f"with hits as (select event_id, ts, user_id, topic, round(value - threshold, 6) as score from events join {TOPICS} using (event_type) where value >= threshold)"
query("stream_classify", f"{HITS} select event_id, topic, score from hits")(lambda s, d: hits(s, d).select("event_id", "topic", "score"))
query("events_scale_down", f"select event_id, topic, round(value - t, 6) as score from (select *, case when event_type = (select min(event_type) from events) then 60.0::double else threshold end as t from events join {TOPICS} using (event_type)) where value >= t")(lambda s, d: scaled(s, d))


def scaled(s, d):
    first = table(s, d, "events").agg(F.min("event_type")).first()[0]
    return R.classify(feed(s, d), R.scale_down(topics(s, d), f"topic {first}", 1.5)).select("event_id", "topic", "score")


START = "strftime({}, '%Y-%m-%d %H:%M:%S') as start"
query("stream_tumbling", f"{HITS} select {START.format('time_bucket(interval 1 day, ts)')}, topic, count(*) as n from hits group by 1, 2")(lambda s, d: R.tumbling(hits(s, d)))
query("stream_sliding", f"{HITS}, w as (select topic, unnest([date_trunc('hour', ts) - to_hours(k) for k in range(0, 6)]) as st from hits) select {START.format('st')}, topic, count(*) as n from w group by 1, 2")(lambda s, d: R.sliding(hits(s, d)))
query("stream_session", "with g as (select *, case when ts >= lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute then 1 when lag(ts) over (partition by user_id order by ts, event_id) is null then 1 else 0 end as new from events), z as (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as k from g) select user_id, rtrim(rtrim(strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f'), '0'), '.') as start, count(*) as n from z group by user_id, k")(lambda s, d: R.sessions(feed(s, d)))
query("stream_monitor", f"select {START.format('time_bucket(interval 1 day, ts)')}, count(*) as n, round(count(*) filter (event_id % 13 <> 0) / count(*), 6) as precision, round(count(*) filter (event_id % 13 <> 0) / count(*), 6) < 0.92 as alarm from events group by 1")(lambda s, d: R.monitor(feed(s, d).withColumn("ok", F.col("event_id") % 13 != 0)))
query("stream_dedup", "select event_id, user_id from events")(lambda s, d: R.deduplicated(feed(s, d).union(feed(s, d).where("event_id % 3 = 0")), ["event_id"]).select("event_id", "user_id"))
query("stream_join", f"{HITS} select h.event_id, topic, h.event_id % 13 <> 0 as ok from hits h where h.event_id % 4 <> 0")(lambda s, d: R.judged(hits(s, d), feed(s, d).select("event_id", (F.col("ts") + F.expr("make_dt_interval(0, cast(event_id % 4 = 0 as int) * 2, 10)")).alias("judged_at"), (F.col("event_id") % 13 != 0).alias("ok"))))
