"""Synonym discovery step by step on catalogue items, and its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from rulegrove.operators import synonyms as S
from rulegrove.queries.systems import INSULTS
from rulegrove.registry import query
from rulegrove.sources.tables import ITEMS_SQL, NOUNS, docs, items

ADJECTIVES = ("blue", "cold", "hot", "large", "new", "old", "red", "small")
TASK = S.Task.from_pattern(r"(small|red|\syn) rings?", "ring")
K, WINDOW = 2, 5


def chain(w_expr: str = "tf * ln(m / df)", k: int = K, window: int = WINDOW) -> str:
    return rf"""with {ITEMS_SQL}, gaps as (select item_id, tokens, unnest({list(range(1, k + 1))}) as gap from items), places as (select *, unnest(range(0, len(tokens) - gap)) as ofs from gaps),
matches as (select item_id || ':' || gap || ':' || ofs as match_id, item_id, gap::int as gap, array_to_string(tokens[ofs + 1 : ofs + gap], ' ') as cand, tokens[greatest(ofs - {window}, 0) + 1 : ofs] as prefix, tokens[ofs + gap + 2 : ofs + gap + {window} + 1] as suffix,
  array_to_string(tokens[ofs + 1 : ofs + gap], ' ') in ('small', 'red') as is_golden from places where regexp_full_match(tokens[ofs + gap + 1], 'rings?')),
long as (select match_id, cand, is_golden, 'p' as side, unnest(prefix) as token from matches union all select match_id, cand, is_golden, 's', unnest(suffix) from matches),
tfs as (select match_id, cand, is_golden, side, token, count(*) as tf from long group by all), dfs as (select side, token, count(*) as df from tfs group by all),
weights as (select match_id, cand, is_golden, side, token, ({w_expr})::double as w from tfs join dfs using (side, token), (select count(*) as m from matches)),
norms as (select match_id, side, sqrt(sum(w * w)) as norm from weights group by all),
units as (select match_id, cand, is_golden, side, token, case when norm > 0 then w / norm else 0 end as w from weights join norms using (match_id, side)),
means as (select cand, side, token, sum(w) / n as w from units join (select cand, count(*) as n from matches where not is_golden group by 1) using (cand) where not is_golden group by cand, side, token, n),
golden as (select side, token, sum(w) / (select count(*) from matches where is_golden) as w from units where is_golden group by all)"""


def scores(golden: str = "golden", wp: float = 0.5, ws: float = 0.5) -> str:
    return f"""dots as (select cand, side, sum(m.w * coalesce(g.w, 0)) as dot, sum(m.w * m.w) as own from means m left join {golden} g using (side, token) group by all), gn as (select side, sum(w * w) as gold from {golden} group by 1),
sims as (select cand, side, case when own > 0 and gold > 0 then dot / sqrt(own * gold) else 0 end as sim from dots left join gn using (side)),
scores as (select cand, round(coalesce(max(sim) filter (side = 'p'), 0), 6) as prefix_sim, round(coalesce(max(sim) filter (side = 's'), 0), 6) as suffix_sim, round({wp} * coalesce(max(sim) filter (side = 'p'), 0) + {ws} * coalesce(max(sim) filter (side = 's'), 0), 6) as score from sims group by 1)"""


C = chain()
matches = lambda s, d: S.extract_matches(items(s, d), TASK, K, WINDOW)
units = lambda s, d, idf=True: S.unit_vectors(S.tfidf(matches(s, d), idf))
means = lambda s, d, idf=True: S.mean_vectors(units(s, d, idf), matches(s, d))
golden = lambda s, d, idf=True: S.golden_vector(units(s, d, idf), matches(s, d))
joined = lambda df: df.withColumns({c: F.array_join(c, " ") for c in ("prefix", "suffix")})
rounded = lambda df: df.withColumn("w", F.round("w", 6))
JOINED = "array_to_string(prefix, ' ') as prefix, array_to_string(suffix, ' ') as suffix"

query("syn_gap_patterns", r"select * from (values (1, '(\w+) rings?'), (2, '(\w+\s+\w+) rings?'), (3, '(\w+\s+\w+\s+\w+) rings?')) v(gap, pattern)")(lambda s, d: s.createDataFrame(list(enumerate(TASK.gap_patterns(3), 1)), "gap int, pattern string"))
query("syn_matches", f"{C} select match_id, item_id, gap, cand, is_golden, {JOINED} from matches")(lambda s, d: joined(matches(s, d)))
query("syn_contexts", f"{C} select match_id, len(prefix)::int as n_prefix, len(suffix)::int as n_suffix from matches")(lambda s, d: matches(s, d).select("match_id", F.size("prefix").alias("n_prefix"), F.size("suffix").alias("n_suffix")))
query("syn_candidates", f"{C} select distinct cand from matches where not is_golden")(lambda s, d: matches(s, d).where("not is_golden").select("cand").distinct())
query("syn_tfidf", f"{C} select match_id, side, token, round(w, 6) as w from weights")(lambda s, d: rounded(S.tfidf(matches(s, d)).select("match_id", "side", "token", "w")))
query("syn_unit_vectors", f"{C} select match_id, side, token, round(w, 6) as w from units")(lambda s, d: rounded(units(s, d).select("match_id", "side", "token", "w")))
query("syn_mean_vectors", f"{C} select cand, side, token, round(w, 6) as w from means")(lambda s, d: rounded(means(s, d)))
query("syn_golden_vectors", f"{C} select side, token, round(w, 6) as w from golden")(lambda s, d: rounded(golden(s, d)))
query("syn_scores", f"{C}, {scores()} select * from scores")(lambda s, d: S.score(means(s, d), golden(s, d)))
query("syn_topk", f"{C}, {scores()} select * from scores order by score desc, cand limit 10")(lambda s, d: S.top_candidates(S.score(means(s, d), golden(s, d))))
query("syn_sample_titles", f"{C} select cand, item_id, title from (select distinct cand, item_id from matches where not is_golden) join items using (item_id) qualify row_number() over (partition by cand order by item_id) <= 3")(lambda s, d: S.sample_titles(matches(s, d), items(s, d)))
RIGHT, WRONG = ("hot", "blue"), ("economy hot", "old")
ROCCHIO = f"moved as (select side, token, sum(w) as w from (select side, token, w from golden union all select side, token, 0.75 / 2 * w from means where cand in {RIGHT} union all select side, token, -0.15 / 2 * w from means where cand in {WRONG}) group by all)"
moved = lambda s, d: S.rocchio(golden(s, d), means(s, d), RIGHT, WRONG)
query("syn_rocchio", f"{C}, {ROCCHIO} select side, token, round(w, 6) as w from moved")(lambda s, d: rounded(moved(s, d)))
query("syn_rescored", f"{C}, {ROCCHIO}, {scores('moved')} select * from scores where cand not in {RIGHT + WRONG}")(lambda s, d: S.score(means(s, d), moved(s, d)).where(~F.col("cand").isin(*RIGHT, *WRONG)))
query("syn_prefix_only", f"{C}, {scores(wp=1.0, ws=0.0)} select cand, score from scores")(lambda s, d: S.score(means(s, d), golden(s, d), 1.0, 0.0).select("cand", "score"))
query("syn_suffix_only", f"{C}, {scores(wp=0.0, ws=1.0)} select cand, score from scores")(lambda s, d: S.score(means(s, d), golden(s, d), 0.0, 1.0).select("cand", "score"))
query("syn_no_idf", f"{chain('tf')}, {scores()} select cand, score from scores")(lambda s, d: S.score(means(s, d, False), golden(s, d, False)).select("cand", "score"))
query("syn_by_frequency", f"{C} select cand, count(*) as n from matches where not is_golden group by 1")(lambda s, d: S.rank_by_frequency(matches(s, d)))
EXPANDED = TASK.expanded(["hot", "blue", "old"])
query("syn_expanded_rule", f"with {ITEMS_SQL} select item_id from items where regexp_matches(title, '(small|red|hot|blue|old) rings?')")(lambda s, d: items(s, d).where(F.col("title").rlike(EXPANDED)).select("item_id"))


# ---- variants: other gap sizes and windows, and no feedback ----
for _k, _window in ((1, 5), (3, 5), (2, 1), (2, 3)):
    query(f"syn_scores_gap{_k}_window{_window}", f"{chain(k=_k, window=_window)}, {scores()} select * from scores")(
        lambda s, d, k=_k, w=_window: score_of(S.extract_matches(items(s, d), TASK, k, w)))


def score_of(matches):
    units = S.unit_vectors(S.tfidf(matches))
    return S.score(S.mean_vectors(units, matches), S.golden_vector(units, matches))


#: Three pages of five without feedback are the first fifteen of the first ranking.
query("syn_no_feedback", f"{chain(k=1)}, {scores()}, r as (select cand, row_number() over (order by score desc, cand) as place from scores) select cand, ((place - 1) // 5 + 1)::int as page from r where place <= 15 and cand in ('blue', 'cold', 'hot', 'large', 'new', 'old')")(lambda s, d: no_feedback(s, d))


def no_feedback(s, d):
    tasks = {"ring": TASK}
    run = S.Sessions(S.matches_of(items(s, d), tasks, 1, WINDOW), tasks, lambda task, page: [c for c in page if c in ADJECTIVES], page=5, feedback=False)
    run.run()
    rows = [(c, k // 5 + 1) for k, c in enumerate(run.seen["ring"]) if c in ADJECTIVES]
    run.close()
    return s.createDataFrame(rows, "cand string, page int")


# ---- forms of tasks: golden words with optional endings, candidates of several words, several right sides ----
FORMS = {"optional plural": r"(smalls?|red|\syn) (rings?|rods?)", "several words": r"(economy small|\syn) rings?", "fixed left side": r"(economy|standard) (small|\syn) plates?"}
FORM_SQL = {
    "optional plural": ("regexp_full_match(tokens[ofs + gap + 1], 'rings?|rods?')", "regexp_full_match({c}, 'smalls?|red')"),
    "several words": ("regexp_full_match(tokens[ofs + gap + 1], 'rings?')", "{c} = 'economy small'"),
    "fixed left side": ("ofs > 0 and tokens[ofs] in ('economy', 'standard') and regexp_full_match(tokens[ofs + gap + 1], 'plates?')", "{c} = 'small'"),
}
query("syn_forms", f"with {ITEMS_SQL}, p as (select *, unnest(range(0, len(tokens) - gap)) as ofs from (select item_id, tokens, unnest([1, 2, 3]) as gap from items)) " + " union all ".join(
    f"select '{name}' as form, count(*) as matches, count(*) filter ({gold.format(c='cand')}) as golden, count(distinct cand) filter (not {gold.format(c='cand')}) as candidates from (select array_to_string(tokens[ofs + 1 : ofs + gap], ' ') as cand from p where {fits})" for name, (fits, gold) in FORM_SQL.items()))(lambda s, d: forms(s, d))


def forms(s, d):
    tasks = {name: S.Task.from_pattern(p) for name, p in FORMS.items()}
    found = S.matches_of(items(s, d), tasks, 3, WINDOW)
    return found.groupBy(F.col("task").alias("form")).agg(F.count("*").alias("matches"), F.count_if("is_golden").alias("golden"), F.countDistinct(F.when(~F.col("is_golden"), F.col("cand"))).alias("candidates"))


# ---- sessions ----
ROW = "noun string, golden string, rounds int, inspected int, found int, rule string"


def session_rows(run, tasks):
    found = run.run()
    out = [(t.type, "|".join(t.golden), run.rounds[name], len(run.seen[name]), len(found[name]), t.expanded(found[name])) for name, t in tasks.items()]
    run.close()
    return out


def session_report(s, d, pairs, page=10, k=3):
    """A row for each (noun, golden words): the other adjectives are what the analyst says yes to."""
    tasks = {f"{noun}:{'|'.join(gold)}": S.Task((), tuple(gold), (f"{noun}s?",), noun) for noun, gold in pairs}
    wanted = {name: set(ADJECTIVES) - set(t.golden) for name, t in tasks.items()}
    run = S.Sessions(S.matches_of(items(s, d), tasks, k, WINDOW), tasks, lambda name, shown: [c for c in shown if c in wanted[name]], page=page)
    return s.createDataFrame(session_rows(run, tasks), ROW)


#: Every noun with three golden pairs; and a lexicon in running text, whose slot has no fixed neighbour and which may find nothing.
PAIRS = (("small", "red"), ("cold", "new"), ("blue", "old"))
ITEM_TASKS = [(n, pair) for n in NOUNS for pair in PAIRS]


def all_tasks(s, d):
    task = {"insult": S.Task((), tuple(INSULTS[:2]), (), "insult")}
    lexicon = S.Sessions(S.matches_of(docs(s, d), task, 1, WINDOW), task, lambda name, shown: [c for c in shown if c in INSULTS[2:]], page=10)
    return session_report(s, d, ITEM_TASKS).union(s.createDataFrame(session_rows(lexicon, task), ROW))


query("syn_session")(lambda s, d: session_report(s, d, [("ring", ("small", "red"))], page=3, k=2))
query("syn_report")(lambda s, d: all_tasks(s, d).agg(F.count("*").alias("tasks"), F.count_if(F.col("found") > 0).alias("successes"), F.max("found").alias("most"), F.min("found").alias("least"), F.round(F.avg("found"), 4).alias("mean"), F.max("rounds").alias("rounds"), F.sum("inspected").alias("inspected")))
