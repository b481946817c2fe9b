"""Queries that SQL cannot express, held against brute force or stated properties."""

from __future__ import annotations

from collections import Counter, defaultdict

import duckdb

from rulegrove import catalog
from rulegrove.operators.compare import both_ways
from rulegrove.queries.synonyms import ADJECTIVES


def rows(spark, folder, name):
    return catalog.QUERIES[name](spark, folder).collect()


def test_approximate_count(spark, folder):
    exact = dict(duckdb.sql(f"select l_returnflag, count(distinct l_partkey) from '{folder}/lineitem.parquet' group by 1").fetchall())
    got = {r["l_returnflag"]: r["parts"] for r in rows(spark, folder, "op_approx_distinct")}
    assert got.keys() == exact.keys() and all(abs(got[k] - n) <= 0.15 * n for k, n in exact.items())


def test_shared_sample_serves_every_rule(spark, folder):
    from rulegrove.queries.upkeep import touch

    touched = defaultdict(set)
    for r in touch(spark, folder).collect():
        touched[r["rule_id"]].add(r["item_id"])
    cells = {r["item_id"]: set(r["rules"].split(",")) for r in rows(spark, folder, "eval_shared_sample")}
    labels = Counter(rule for rules in cells.values() for rule in rules)
    assert all(i in touched[rule] for i, rules in cells.items() for rule in rules)
    assert all(labels[rule] >= min(10, len(items)) for rule, items in touched.items())
    assert len(cells) < sum(min(10, len(items)) for items in touched.values())  # sharing saves labels


def test_loop_improves(spark, folder):
    got = sorted(rows(spark, folder, "improve_loop"), key=lambda r: r["round"])
    assert got[0]["precision"] < 0.92 <= got[-1]["precision"] and "g1" in got[-1]["rules_off"].split(",")


def test_svm_beats_the_most_frequent_type(spark, folder):
    truth = dict(duckdb.sql(f"select p_partkey, split_part(p_name, ' ', 2) from '{folder}/part.parquet'").fetchall())
    got = rows(spark, folder, "learn_svm")
    right = sum(truth[r["item_id"]] == r["type"] for r in got)
    assert right > 2 * max(Counter(truth[r["item_id"]] for r in got).values())


def test_minhash_against_the_exact_join(spark, folder):
    exact = {(r["id_a"], r["id_b"]) for r in rows(spark, folder, "em_prefix_filter_whole")}
    found = {(r["id_a"], r["id_b"]) for r in rows(spark, folder, "em_minhash")}
    assert exact and found <= exact and len(found) >= 0.9 * len(exact)

    def grams(text):
        t = text.lower()
        return {t[k : k + 3] for k in range(max(1, len(t) - 2))}

    bags = {i: grams(t) for i, t in duckdb.sql(f"select item_id, text from '{folder}/benchmark.parquet' union all select doc_id + 1000000, text from '{folder}/documents.parquet'").fetchall()}
    ids = sorted(bags)
    want = {(a, b) for k, a in enumerate(ids) for b in ids[k + 1 :] if len(x := bags[a] & bags[b]) >= 0.8 * (len(bags[a]) + len(bags[b]) - len(x)) - 1e-9}
    assert exact == want


def test_sessions(spark, folder):
    (one,) = rows(spark, folder, "syn_session")
    assert one["rounds"] <= 3 and one["inspected"] <= 9 and set(one["rule"][1:].split(")")[0].split("|")) <= set(ADJECTIVES)
    (report,) = rows(spark, folder, "syn_report")
    assert report["tasks"] == 25 and report["successes"] >= 24 and report["most"] == len(ADJECTIVES) - 2 and report["rounds"] <= 3


def test_both_ways_sees_each_difference(spark):
    a = spark.createDataFrame([(1, "x"), (1, "x"), (2, None)], "k int, v string")
    b = spark.createDataFrame([(1, "x"), (2, None), (3, "y")], "k int, v string")
    assert tuple(both_ways("t", a, b).first()) == ("t", 3, 3, 1, 1)
    assert tuple(both_ways("t", a, a).first()) == ("t", 3, 3, 0, 0)
    assert tuple(both_ways("t", a, a.limit(0)).first()) == ("t", 3, 0, 3, 0)
    assert tuple(both_ways("t", a.limit(0), a.limit(0)).first()) == ("t", 0, 0, 0, 0)
