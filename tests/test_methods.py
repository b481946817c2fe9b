"""Worked examples with known numbers, exact baselines and properties."""

from __future__ import annotations

import random

import pyarrow as pa
import pytest
from pyarrow.parquet import write_table
from pyspark.sql import functions as F

from rulegrove.functions.text import contains_in_order, tokens
from rulegrove.operators import evaluation as E
from rulegrove.operators import execution as X
from rulegrove.operators import mining as M
from rulegrove.operators import selection as S
from rulegrove.operators import synonyms as Y
from rulegrove.plans import pipeline as P
from rulegrove.sources.snapshots import read_snapshot, write_snapshot
from rulegrove.sources.storage import shared_folder
from rulegrove.sources.tables import items

RINGS = ["economy small ring size 5 boxed", "economy red ring size 5 boxed", "economy hot ring size 5 boxed", "promo cold ring size 1 boxed", "plated onion ring frozen snack", "pure calamari ring frozen snack tin"]


def titles(spark, texts):
    return spark.createDataFrame(list(enumerate(texts, 1)), "item_id long, title string").withColumn("tokens", tokens(F.lower("title")))


def test_synonym_scores_and_feedback(spark):
    task = Y.Task((), ("small", "red"), ("ring",))
    m = Y.extract_matches(titles(spark, RINGS), task, 1)
    units = Y.unit_vectors(Y.tfidf(m))
    means, golden = Y.mean_vectors(units, m), Y.golden_vector(units, m)
    got = {r["cand"]: (r["prefix_sim"], r["suffix_sim"], r["score"]) for r in Y.score(means, golden).collect()}
    assert got == {"hot": (1.0, 1.0, 1.0), "cold": (0.0, 0.194286, 0.097143), "onion": (0.0, 0.0, 0.0), "calamari": (0.0, 0.0, 0.0)}
    moved = Y.rocchio(golden, means, ["hot"], ["onion"])
    after = {r["cand"]: r["score"] for r in Y.score(means, moved).collect()}
    assert after == pytest.approx({"hot": 0.996347, "cold": 0.096788, "onion": -0.085401, "calamari": -0.027974}, abs=2e-6)
    assert [r["cand"] for r in Y.top_candidates(Y.score(means, moved), 10, ["hot", "onion"]).collect()] == ["cold", "calamari"]


def test_synonym_ranking_on_items(spark):
    task = Y.Task.from_pattern(r"(small|red|\syn) rings?")
    m = Y.extract_matches(items(spark, "/root/testdata/sf0.01"), task, 1)
    assert m.count() == 248
    units = Y.unit_vectors(Y.tfidf(m))
    got = [(r["cand"], r["score"]) for r in Y.top_candidates(Y.score(Y.mean_vectors(units, m), Y.golden_vector(units, m))).collect()]
    assert got == [("hot", 0.789399), ("blue", 0.787184), ("old", 0.774087), ("new", 0.769692), ("cold", 0.731583), ("large", 0.719708)]


def test_session_finds_all_hidden_words(spark, folder):
    wanted = {"hot", "blue", "old", "new", "cold", "large"}
    run = Y.Session(items(spark, folder), Y.Task.from_pattern(r"(small|red|\syn) rings?"), lambda page: [c for c in page if c in wanted], k=1, page=3)
    assert set(run.run()) == wanted and run.rounds <= 3
    run.close()


def test_a_gap_does_not_cross_punctuation(spark):
    m = Y.extract_matches(titles(spark, ["new extra cold rolled plates, 2 pack", "blue, plates"]), Y.Task((), ("x",), ("plates?",)), 1)
    got = [(r["cand"], r["prefix"], r["suffix"]) for r in m.collect()]
    assert got == [("rolled", ["new", "extra", "cold"], ["2", "pack"])]


COVER = {"A": {1, 2, 3, 4, 5, 6}, "B": {1, 2, 3}, "C": {4, 5}, "E": {7}, "F": {6, 7, 8}}
CONF = {"A": 0.5, "B": 0.9, "C": 0.8, "E": 0.95, "F": 0.4}


def as_cells(cover):
    return {r: dict.fromkeys(x, 1) for r, x in cover.items()}


def value(chosen):
    return round(sum(max(CONF[r] for r in chosen if p in COVER[r]) for p in set().union(*(COVER[r] for r in chosen))), 6)


@pytest.mark.parametrize("q", [3, 5])
def test_greedy_selectors(q):
    plain = [r for r, _ in S.pick_greedily(as_cells(COVER), CONF, q, set())]
    assert plain == ["A", "E", "F"] and value(plain) == 4.35
    tiered = S.tiers(as_cells(COVER), CONF, q, 0.7)
    assert [(r, t) for r, _, t in tiered] == [("B", "high"), ("C", "high"), ("E", "high")] + ([("F", "low")] if q == 5 else [])
    assert value([r for r, _, _ in tiered]) == (5.25 if q == 3 else 6.05)
    best, chosen = S.select_exact(COVER, CONF, q)
    assert (round(best, 6), set(chosen)) == ((5.5, {"B", "C", "F"}) if q == 3 else (6.15, set("ABCEF")))


def test_low_tier_sees_only_what_the_high_tier_leaves():
    cover = {"h": {1: 5, 2: 5}, "same": {1: 5, 2: 5}, "more": {2: 5, 3: 1}}
    assert S.tiers(cover, {"h": 0.9, "same": 0.6, "more": 0.1}, 3, 0.7) == [("h", 10, "high"), ("more", 1, "low")]


def test_lazy_greedy_equals_plain_greedy():
    r = random.Random(3)
    for _ in range(60):
        cover = {f"r{k}": dict.fromkeys(r.sample(range(12), r.randrange(1, 8)), 2) for k in range(7)}
        conf = {k: round(r.random(), 2) for k in cover}
        seen, want = set(), []
        while len(want) < 4:
            new = {k: sum(n for c, n in x.items() if c not in seen) for k, x in cover.items() if k not in want}
            k = min(new, key=lambda x: (-new[x] * max(conf[x], S.TINY), -new[x], -conf[x], x), default=None)
            if k is None or not new[k]:
                break
            want.append(k)
            seen |= cover[k].keys()
        assert [k for k, _ in S.pick_greedily(cover, conf, 4, set())] == want
    assert S.pick_greedily({}, {}, 5, set()) == [] and S.pick_greedily(as_cells(COVER), CONF, 0, set()) == []
    assert [k for k, _ in S.pick_greedily({"a": {1: 1}}, {"a": 0.0}, 3, set())] == ["a"]


def test_wide_choice_equals_the_grouped_one(spark):
    """A type too large for one task is chosen by DataFrame steps, with the same picks, gains and tiers."""
    rng = random.Random(3)
    rows = [(t, f"{t}{r}", p) for t in "tu" for r in range(12) for p in range(40) if rng.random() < 0.25] + [("v", r, p) for r, x in COVER.items() for p in x]
    touch = spark.createDataFrame(rows, "type string, rule_id string, item_id int")
    conf = spark.createDataFrame(sorted({(t, r, round(rng.random(), 2)) for t, r in sorted({(t, r) for t, r, _ in rows})}), "type string, rule_id string, conf double")
    for choose in (S.select_greedy, S.select_tiered, S.select_marginal):
        one, many = ({tuple(r) for r in choose(touch, conf, 5, most=most).collect()} for most in (S.MOST_ENTRIES, 0))
        assert one == many and {r[0] for r in one} == {"t", "u", "v"}
    assert S.select_greedy(touch.limit(0), conf, 5).isEmpty()


def test_marginal_choice_by_force():
    rng = random.Random(4)
    for _ in range(200):
        cover = {f"r{k}": {c: rng.randrange(1, 4) for c in range(8) if rng.random() < 0.4} for k in range(6)}
        sizes = {c: n for x in cover.values() for c, n in x.items()}
        cover = {r: {c: sizes[c] for c in x} for r, x in cover.items()}
        conf = {r: round(rng.random(), 2) for r in cover}
        best, want, left = {}, [], set(cover)
        while left and len(want) < 4:
            gain = {r: round(sum(n * max(0.0, conf[r] - best.get(c, 0.0)) for c, n in cover[r].items()), 9) for r in left}
            r = min(left, key=lambda x: (-gain[x], -conf[x], x))
            if gain[r] <= 0:
                break
            want.append(r)
            best |= {c: max(conf[r], best.get(c, 0.0)) for c in cover[r]}
            left.remove(r)
        assert [r for r, _, _ in S.pick_marginally(cover, conf, 4)] == want


def test_mining_small(spark):
    rows = titles(spark, ["a b c", "a c", "a a"]).withColumn("type", F.lit("t"))
    got = {(tuple(r["seq"]), r["n"]) for r in M.mine(rows, support=0.5).collect()}
    assert got == {(("a",), 3), (("c",), 2), (("a", "c"), 2)}
    assert [r["seq"] for r in M.to_rules(M.mine(rows, support=0.5)).collect()] == [["a", "c"]]


def test_levels_equal_enumeration(spark):
    r = random.Random(5)
    rows = titles(spark, [" ".join(r.choices("abcd", k=r.randrange(1, 7))) for _ in range(40)]).withColumn("type", F.when(F.col("item_id") % 2 == 0, "x").otherwise("y"))
    a, b = M.mine(rows, support=0.2), M.mine_by_enumeration(rows, support=0.2)
    assert a.count() > 20 and a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_ordered_containment(spark):
    df = spark.createDataFrame([(["a", "x", "b", "c"],), (["c", "a"],), ([],)], "w array<string>")
    assert [r[0] for r in df.select(contains_in_order(F.col("w"), F.array(F.lit("a"), F.lit("c")))).collect()] == [True, False, False]


def test_non_ascii_tokens(spark):
    assert titles(spark, ["éring ring a"]).first()["tokens"] == ["éring", "ring", "a"]


def test_white_before_black(spark):
    its = titles(spark, ["blue ring box"])
    state = P.RuleState((("w1", "ring", "ring"), ("w2", "box", "box")), (("b1", "ring box", "ring"),))
    assert [r["type"] for r in state.run(its).collect()] == ["box"]
    down = state.scale_down(types=["box"])
    assert down.run(its).isEmpty() and [r["type"] for r in down.restore(0).run(its).collect()] == ["box"]


def test_a_trial_reads_its_own_buckets(spark, folder):
    its = items(spark, folder)
    bench = X.DataIndex.write(its, shared_folder(spark))
    rows = {r["item_id"]: r["tokens"] for r in its.collect()}
    for words in (["small", "ring"], ["ring", "small"], ["brand", "1", "size", "1"], ["size"], ["1", "1"], ["none"], ["ring", "none"], []):
        def holds(tokens, words=words):
            left = iter(tokens)
            return bool(words) and all(w in left for w in words)

        assert {r["item_id"] for r in bench.try_words(words).collect()} == {i for i, t in rows.items() if holds(t)}, words
    plan = bench.read(["ring"])._jdf.queryExecution().executedPlan().toString()
    part = lambda name: plan.partition(f"{name}: [")[2].partition("]")[0]
    assert "bucket#" in part("PartitionFilters") and "word" in part("PushedFilters") and "title" not in plan


def test_all_ways_of_running_rules_agree(spark, folder):
    its = items(spark, folder)
    rules = spark.createDataFrame([(f"{a}>{b}", [a, b], f"(^| ){a} (.* )?{b}( |$)") for a in ("small", "economy", "promo", "brand") for b in ("ring", "size", "2")], "rule_id string, words array<string>, pattern string")
    want = X.naive(its, rules)
    bench = X.DataIndex.write(its, shared_folder(spark))
    for got in (X.by_rule_index(its, rules), X.by_data_index(bench, rules), X.in_grid(its, rules)):
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
    plan = X.by_rule_index(its, rules)._jdf.queryExecution().toString()
    assert "BroadcastNestedLoopJoin" not in plan and "BroadcastHashJoin" in plan


def test_shared_samples_cost_less_and_weights_mend_them(spark):
    touch = spark.createDataFrame([("A", i) for i in range(1, 7)] + [("B", i) for i in range(4, 10)], "rule_id string, item_id long")
    assert sorted(r["item_id"] for r in E.shared_sample(touch, 3, "s").collect()) == [4, 5, 6]
    sample = spark.createDataFrame([(i, i not in (4, 5, 6)) for i in (1, 4, 5, 6, 7)], "item_id long, ok boolean")
    assert {r["rule_id"]: r["precision"] for r in E.poststratified(touch, sample).collect()} == {"A": 0.5, "B": 0.5}


def test_improve_stops_when_good_enough(spark, folder):
    its = items(spark, folder)
    truth = its.select("item_id", F.col("type").alias("truth"))
    state = P.RuleState((("bad", "brand", "ring"), ("w", "rods?", "rod")))
    out, seen = P.improve(its, truth, state, lambda flagged, st: st.scale_down(rules=["bad"]))
    assert seen[0] < P.FLOOR <= seen[-1] and out.off_rules == {"bad"}


def test_grams_and_blocked_matching(spark):
    from rulegrove.functions.text import grams
    from rulegrove.operators.matching import MatchRule, match

    texts = ["", "ab", "abcabc", "aé😀b"]
    got = spark.createDataFrame(list(enumerate(texts)), "id long, text string").select("id", grams(F.col("text")).alias("g")).orderBy("id").collect()
    assert [sorted(r["g"]) for r in got] == [sorted({t[i : i + 3] for i in range(max(1, len(t) - 2))}) for t in texts]
    rows = [(1, "x", "a red ring for sale"), (2, "x", "a red ring for sale!"), (3, "y", "a red ring for sale"), (4, None, "a red ring for sale"), (5, "x", None), (6, "x", "quite another text"), (7, "x", "a red ring for sale")]
    pairs = match(spark.createDataFrame(rows, "id long, block string, text string"), MatchRule("m", ("block",), "text", 0.8)).collect()
    assert sorted((r["id_a"], r["id_b"]) for r in pairs) == [(1, 2), (1, 7), (2, 7)]


def test_whole_selection_is_the_brute_force_one(spark, folder):
    """All sequences of a support of 0.001 and up to 500 rules for each of eight types, chosen by trying every rule at each step."""
    from collections import defaultdict
    from itertools import combinations

    from rulegrove import catalog

    run = lambda n: catalog.QUERIES[f"gen_whole_{n}"](spark, folder)
    cover, size = defaultdict(set), defaultdict(int)
    for r in items(spark, folder).collect():
        size[r["type"]] += 1
        for n in (2, 3, 4):
            for seq in combinations(r["tokens"], n):
                cover[r["type"], f"m:{r['type']}>" + ".*".join(seq)].add(r["item_id"])
    cover = {k: v for k, v in cover.items() if len(v) >= 0.001 * size[k[0]]}
    got = defaultdict(set)
    for r in run("coverage").collect():
        got[r["type"], r["rule_id"]].add(r["item_id"])
    assert got == cover and len(size) == 8
    conf = {r["rule_id"]: r["conf"] for r in M.confidence(M.to_rules(M.mine(items(spark, folder)))).collect()}
    want, tier = set(), set()
    for t in size:
        pool = {k[1]: v for k, v in cover.items() if k[0] == t}

        def picks(pool, done, q):
            out = []
            while len(out) < q:
                new, r = min(((-len(v - done) * conf[r], -len(v - done), -conf[r], r) for r, v in pool.items()))[1::2]
                if not new:
                    break
                out.append((r, -new))
                done |= pool[r]
            return out

        want |= {(t, r, k, n) for k, (r, n) in enumerate(picks(pool, set(), 500), 1)}
        done = set()
        high = picks({r: v for r, v in pool.items() if conf[r] >= 0.7}, done, 500)
        low = picks({r: v for r, v in pool.items() if conf[r] < 0.7}, done, 500 - len(high))
        tier |= {(t, r, k, n) for k, (r, n) in enumerate(high + low, 1)}
    assert {(r["type"], r["rule_id"], r["pick"], r["gain"]) for r in run("select_greedy").collect()} == want
    assert {(r["type"], r["rule_id"], r["pick"], r["gain"]) for r in run("select_tiered").collect()} == tier
    assert run("prefixspan").select("type").distinct().count() == 8


def test_documents_match_whole_and_in_all_languages(spark, folder):
    from rulegrove import catalog
    from rulegrove.sources.tables import table

    text = {r[0]: r[1].lower() for r in table(spark, folder, "benchmark").select("item_id", "text").collect()} | {r[0] + 1000000: r[1].lower() for r in table(spark, folder, "documents").select("doc_id", "text").collect()}
    grams = {i: {t[k : k + 3] for k in range(max(len(t) - 2, 1))} for i, t in text.items()}
    ids = sorted(grams)
    sim = {(a, b): len(x & y) / len(x | y) for k, a in enumerate(ids) for b in ids[k + 1 :] for x, y in [(grams[a], grams[b])]}
    want = {p for p, v in sim.items() if round(v, 9) >= 0.8}
    assert {(r["id_a"], r["id_b"]) for r in catalog.QUERIES["em_prefix_filter_whole"](spark, folder).collect()} == want
    near = {(r["id_a"], r["id_b"]): r["similarity"] for r in catalog.QUERIES["em_minhash"](spark, folder).collect()}
    # the hashed grams may fall together, so pairs at the edge may differ
    assert {p for p in want if sim[p] >= 0.9} <= set(near) and all(sim[p] >= 0.75 for p in near)
    masked = {r["doc_id"]: r["masked"] for r in catalog.QUERIES["fn_regex_whole"](spark, folder).collect()}
    assert not any(v in m for m in masked.values() for v in "aeiou") and sum(map(len, masked.values())) > 50 * len(masked)


def test_prefix_filter_reads_all_texts_to_their_end(spark, tmp_path):
    """Texts that differ after 200 characters only, that are alike but for their first 200, and that are not German."""
    from rulegrove import catalog
    from tests.compare import check

    r = random.Random(4)
    words = lambda n: " ".join("".join(r.choices("abcdefghijklmnop", k=6)) for _ in range(n))
    head, body = words(40), words(400)
    docs = [(1, head + words(300), "de"), (2, head + words(300), "de"), (3, words(30) + body, "de"), (4, words(30) + body, "fr"), (5, body, "en"), (6, body.upper(), None), (7, "", "en"), (8, "ab", "en"), (9, "AB", "de"), (10, "日本😀語" * 3, "xx"), (11, "日本😀語" * 4, "xx")]
    write_table(pa.table([list(c) for c in zip(*docs)], ["doc_id", "text", "lang"]), tmp_path / "documents.parquet")
    write_table(pa.table([[0, 1], [body + words(20), head]], ["item_id", "text"]), tmp_path / "benchmark.parquet")
    got = {(r["id_a"], r["id_b"]) for r in catalog.QUERIES["em_prefix_filter"](spark, str(tmp_path)).collect()}
    m = 1000000
    assert {(m + 3, m + 4), (m + 5, m + 6), (0, m + 5), (m + 8, m + 9), (m + 10, m + 11)} <= got and not {(m + 1, m + 2), (1, m + 1)} & got
    assert check(spark, str(tmp_path), "em_prefix_filter", catalog.QUERIES, catalog.ORACLES) == f"same: {len(got)}"


@pytest.mark.parametrize("least", [0.5, 0.8, 1.0])
def test_blocks_of_gram_sets_lose_no_pair(spark, monkeypatch, least):
    """Many small blocks, sets of one gram to some thousands, equal texts, null texts and null ids, against every pair."""
    from rulegrove.operators import gram_blocks, matching

    monkeypatch.setattr(gram_blocks, "BLOCK", (4, 16))
    r = random.Random(5)
    texts = ["", "a", "ab", "abc", "abcd", "ABCD", "é日😀", "é日😀x"]
    for n in (5, 12, 40, 150, 700, 3000):
        for _ in range(5):
            t = r.choices("abcdefghij klmn", k=n)
            texts.append("".join(t))
            for share in (0.01, 0.04, 0.1):
                texts.append("".join(r.choice("xyz") if r.random() < share else c for c in t))
    rows = [*enumerate(texts + texts[:9], -5), (None, "abc"), (None, None), (999, None)]
    got = matching.match_by_prefix(spark.createDataFrame(rows, "id long, text string"), "text", least).collect()
    sets = {i: {t[k : k + 3] for k in range(max(len(t) - 2, 1))} for i, t in ((i, t.lower()) for i, t in rows if i is not None and t is not None)}
    want = {(a, b): round(len(x & y) / len(x | y), 9) for a, x in sets.items() for b, y in sets.items() if a < b}
    want = {p: v for p, v in want.items() if v >= least}
    assert len(got) == len(want) > 20 and {(r["id_a"], r["id_b"]): r["similarity"] for r in got} == pytest.approx(want, abs=2e-9)


def test_synonym_report_has_every_task():
    from rulegrove.queries import synonyms as Q

    assert len(set(Q.ITEM_TASKS)) == 24 and len({n for n, _ in Q.ITEM_TASKS}) == 8 and all(set(g) < set(Q.ADJECTIVES) for _, g in Q.ITEM_TASKS)


def test_rule_snapshots(spark, tmp_path):
    rules = spark.createDataFrame([("a", "x"), ("b", "y")], "rule_id string, pattern string")
    where = str(tmp_path / "rules")
    write_snapshot(rules, where, 1)
    write_snapshot(rules.where("rule_id = 'a'"), where, 2)
    assert read_snapshot(spark, where).count() == 1 and read_snapshot(spark, where, 1).count() == 2 and read_snapshot(spark, where).columns == ["rule_id", "pattern"]
    with pytest.raises(Exception, match="exists"):
        write_snapshot(rules, where, 2)


def test_quality_of_nothing(spark):
    none = spark.createDataFrame([], "item_id long, type string, truth string")
    row = P.quality(none, none.select("item_id", "truth")).first()
    assert row["precision"] is None and row["recall"] is None


def test_rules_are_broadcast_lightly(spark, folder):
    """A level is broadcast once for both of its joins, and titles meet rules by ids alone: broadcasts pass through the driver."""
    from rulegrove.queries.generation import Mined

    rows = items(spark, folder).where("item_id % 4 = 0")
    m = Mined.of(rows, 0.1)
    (sent,) = [line for line in m.touched._jdf.queryExecution().executedPlan().toString().splitlines() if "BroadcastExchange" in line]
    assert "List(input[0, string" in sent and "input[1" not in sent
    assert {tuple(r) for r in m.coverage.collect()} == {tuple(r) for r in M.coverage(m.rules, rows).collect()}
    level = m.sequences.where("size(seq) = 2").withColumn("rest", F.array(F.lit("size")))
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = M._longer(level, F.broadcast(level.select("type", "seq")), 3)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert plan.count("BroadcastExchange") - plan.count("ReusedExchange") <= 1 and "ReusedExchange" in plan


def test_touches_are_not_broadcast(spark, folder):
    """Touches made of a small file of titles are far larger than Spark takes them for, and a broadcast of them fills the driver."""
    from rulegrove.queries.generation import Mined, objective

    plan = objective(Mined.of(items(spark, folder), 0.1), 3)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" in plan and "rightHint=(strategy=broadcast)" in plan and plan.count("Join Inner") == 1


def test_few_titles_are_many_tasks(spark, folder):
    """A few kB of titles make far more sub-sequences; they are dealt to as many tasks as a shuffle has, 4 in these tests."""
    rows = items(spark, folder)
    equal = M.equal_titles(rows)
    assert len(equal.inputFiles()) == 4
    want = rows.groupBy("type", "tokens").count()
    assert sorted(map(repr, equal.select("type", "tokens", "n").collect())) == sorted(map(repr, want.withColumnRenamed("count", "n").collect()))
    assert equal.select("title").distinct().count() == equal.count()


def test_only_held_items_are_judged(spark, folder, monkeypatch):
    from rulegrove.queries import generation as G
    from rulegrove.queries import pipeline as Q

    kept, found, touches = [], [], Q.tier_touches
    monkeypatch.setattr(Q, "written", lambda df: kept.append(df) or df)
    monkeypatch.setattr(Q, "tier_touches", lambda *a: found.append(touches(*a)) or found[-1])
    Q.decline_before_after(spark, folder)
    held = {tuple(r) for r in Q.preds(spark, folder).collect() if r["item_id"] % 5 == 0}
    assert {tuple(r) for r in kept[0].collect()} == held and held
    monkeypatch.setattr(G, "tier_touches", lambda *a: found.append(touches(*a)) or found[-1])
    G.decline_reduction(spark, folder, G.some(spark, folder), 3)
    assert [{r["item_id"] % 5 for r in f.collect()} for f in found] == [{0}, {0}]


def test_mining_writes_its_levels(spark):
    rows = titles(spark, ["a b c", "a b c", "b a c", "c b"]).withColumn("type", F.lit("t"))
    found = M.mine(rows, support=0.3)
    assert {(" ".join(r["seq"]), r["n"]) for r in found.collect()} == {("a", 3), ("b", 4), ("c", 4), ("a b", 2), ("a c", 3), ("b c", 3), ("a b c", 2)}
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan  # a level that stands in the plan of the next ones three times fills the driver


def test_equal_titles_count_as_many(spark):
    one = spark.createDataFrame([("t", "r1", 1, 3), ("t", "r2", 1, 3), ("t", "r1", 2, 1)], "type string, rule_id string, item_id long, n long")
    each = spark.createDataFrame([("t", r, i) for r, i in (("r1", 1), ("r1", 2), ("r1", 3), ("r2", 1), ("r2", 2), ("r2", 3), ("r1", 4))], "type string, rule_id string, item_id long")
    conf = spark.createDataFrame([("t", "r1", 0.5), ("t", "r2", 0.9)], "type string, rule_id string, conf double")
    for run in (S.cells, lambda x: S.select_greedy(x, conf, 5), lambda x: S.objective(conf, x, conf), lambda x: S.review_queue(conf.withColumn("tier", F.lit("high")), x)):
        assert sorted(map(tuple, run(one).collect()), key=repr) == sorted(map(tuple, run(each).collect()), key=repr)
    assert [tuple(r) for r in S.objective(conf, one, conf).collect()] == [("t", 3.2, 4)]


def test_coverage_of_equal_titles(spark):
    rows = titles(spark, ["a x b", "a x b", "b a"]).withColumn("type", F.lit("t"))
    rules = spark.createDataFrame([("t", "r", ["a", "b"])], "type string, rule_id string, seq array<string>")
    assert sorted(tuple(r) for r in M.coverage(rules, rows).collect()) == [("t", "r", 1), ("t", "r", 2)]


def test_ranges_round_fractions_of_seconds(spark, tmp_path):
    import duckdb

    from rulegrove import catalog
    from tests.compare import check

    at = ["2024-01-01 00:00:00.6", "2024-01-02 00:00:00.4", "2024-01-02 00:00:00.5", "2024-01-02 00:00:01.5", "2024-01-02 00:00:02.5", "1969-12-31 23:59:59.5", None, None]
    values = ", ".join(f"({k}::bigint, 1::bigint, {f'timestamp {t!r}' if t else 'null::timestamp'})" for k, t in enumerate(at))
    duckdb.execute(f"copy (select * from (values {values}) v(event_id, user_id, ts)) to '{tmp_path}/events.parquet' (format parquet)")
    assert check(spark, str(tmp_path), "op_win_range", catalog.QUERIES, catalog.ORACLES) == "same: 8"


@pytest.mark.parametrize("name", ["maint_consolidate", "maint_orphans", "maint_ruleset_diff", "maint_split", "maint_subsumed_syntax", "rules_parse"])
def test_rules_come_from_a_table(spark, folder, name):
    from rulegrove import catalog

    found = catalog.QUERIES[name](spark, folder)
    assert any("part.parquet" in f for f in found.inputFiles()) and found.count() > 0


def test_split_of_a_rule_set(spark):
    from rulegrove.operators.maintenance import split_rules

    rules = spark.createDataFrame([("a", "(x|y) z|w"), ("b", None), ("c", "q")], "rule_id string, pattern string")
    assert sorted(tuple(r) for r in split_rules(rules).collect()) == [("a.1", "(x|y) z"), ("a.2", "w"), ("c.1", "q")]
    assert split_rules(rules.where("rule_id = 'b'")).collect() == []


def test_prefix_pairs_with_copies(spark):
    from rulegrove.operators.matching import match_by_prefix

    random.seed(4)
    texts = ["".join(random.choice("abc") for _ in range(random.randint(0, 40))) for _ in range(60)]
    texts += [t[:-1] + "z" for t in texts[:30]] + texts[:20] + [texts[0].upper(), "", "", None, None]
    rows = spark.createDataFrame(list(enumerate(texts)), "id long, text string")
    bags = {i: {t.lower()[k : k + 3] for k in range(max(1, len(t) - 2))} for i, t in enumerate(texts) if t is not None}
    want = {(a, b, round(len(x & y) / len(x | y), 9)) for a, x in bags.items() for b, y in bags.items() if a < b and round(len(x & y) / len(x | y), 9) >= 0.8}
    found = match_by_prefix(rows, "text", 0.8)
    assert len(want) > 20 and sorted(tuple(r) for r in found.collect()) == sorted(want)
    assert "bit_count" in found._jdf.queryExecution().optimizedPlan().toString()  # pairs are judged before their grams are exchanged
