"""Registered queries read whole tables and whole texts."""
import os

import pytest

from annocorr.plans import methods


def test_quality_rounds_read_whole_texts(spark, tmp_path, monkeypatch):
    head = "same words " * 300
    docs = [(1, head + "calm"), (2, head + "loud"), (3, "short")]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, 1), (2, 1), (3, 0)], "doc_id long, quality int").write.parquet(str(tmp_path / "labels.parquet"))
    seen = []
    monkeypatch.setattr(methods.g, "refine", lambda anns, **_: (None, seen.append({tuple(r) for r in anns.collect()})))
    methods.accuracy_by_iter_quality(spark, str(tmp_path))
    assert seen == [{(docs[0][1], "1"), (docs[1][1], "1"), (docs[2][1], "0")}]


def test_matchers_and_pairs_of_every_tuple(spark):
    import duckdb

    import __spark_entry__ as e
    from annocorr.plans import base as b

    d = "/root/testdata/sf0.001"
    if not os.path.isdir(d):
        pytest.skip("tables are not here")
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "events"):
        con.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
    txn = [(r.tid, set(r["items"])) for r in b.txn(spark, d).collect()]
    rules = [(r.rule_id, r.rhs, set(r.lhs.split("&"))) for r in b.interesting_grules(spark, d).where("kind = 'd2a'").collect()]
    brute = sorted((t, i, a) for t, items in txn for i, a, lhs in rules if lhs <= items)
    assert {t % 10 for t, _, _ in brute} == set(range(10))
    made = {}
    for name in ("match_indexed", "match_scan", "match_anchor", "join_theta_scan_match", "udtf_subsets"):
        df = e.queries()[name](spark, d)
        sql = con.sql(e.oracle_sql()[name])
        made[name] = sorted(map(tuple, df.select(*sql.columns).collect()))
        assert made[name] == sorted(sql.fetchall())
    assert made["match_scan"] == made["match_anchor"] == made["match_indexed"] == brute
    assert made["udtf_subsets"] == sorted(map(tuple, e.queries()["arr_explode_subsets"](spark, d).collect()))


def _against_sql(spark, name, d="/root/testdata/sf0.001"):
    import duckdb

    import __spark_entry__ as e

    if not os.path.isdir(d):
        pytest.skip("tables are not here")
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "events"):
        con.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
    df, sql = e.queries()[name](spark, d), con.sql(e.oracle_sql()[name])
    assert sorted(df.columns) == sorted(sql.columns)
    rows = df.collect()
    assert sorted(tuple(r[c] for c in sql.columns) for r in rows) == sorted(sql.fetchall())
    return rows


def test_sorted_union_holds_every_annotation(spark, monkeypatch):
    from annocorr.plans import surrounding

    rel = spark.createDataFrame([(1, "N", "S"), (2, "N", "S"), (3, "N", "T"), (4, "M", None), (5, "M", "S")], "tid long, nation string, segment string")
    att = [(1, "pub:N:S"), (1, "com:b"), (2, "com:b"), (2, "com:a"), (2, "flag:many"), (2, None), (3, "supp:7"), (3, "ref:N:T"), (4, "com:c"), (5, None)]
    att = spark.createDataFrame(att, "tid long, ann string")
    monkeypatch.setattr(surrounding.b, "relation", lambda *_: rel)
    monkeypatch.setattr(surrounding.b, "att", lambda *_: att)
    got = {(r.nation, r.segment): r.anns for r in surrounding.agg_sorted_union(spark, "").collect()}
    assert got == {("N", "S"): "com:a|com:b|flag:many|pub:N:S", ("N", "T"): "ref:N:T|supp:7", ("M", None): "com:c", ("M", "S"): None}


def test_sorted_union_equals_its_sql(spark):
    rows = _against_sql(spark, "agg_sorted_union")
    assert {a.split(":")[0] for r in rows for a in r.anns.split("|")} == {"pub", "ref", "flag", "supp", "com"}


def test_evidence_shows_each_rule_with_four_measures(spark, monkeypatch):
    from annocorr.functions.measures import with_measures

    rules = [("d2a", "b:1&c:2", "x", 19, 20, 25, 1000), ("d2a", "a:1", "x", 40, 40, 50, 1000), ("d2a", "b:1", "y", 3, 4, 5, 1000), ("a2a", "x", "y", 3, 4, 5, 1000)]
    rules = with_measures(spark.createDataFrame(rules, "kind string, lhs string, rhs string, n_both long, n_lhs long, n_rhs long, n_total long"))
    ids = {(r.kind, r.lhs): r.rule_id for r in rules.collect()}
    recs = [(1, "x", ids["d2a", "b:1&c:2"], "pending"), (1, "x", ids["d2a", "a:1"], "pending"), (2, "y", ids["d2a", "b:1"], "pending")]
    recs = spark.createDataFrame(recs, "tid long, ann string, rule_id string, status string")
    monkeypatch.setattr(methods.b, "recommendations", lambda *_: recs)
    monkeypatch.setattr(methods.b, "interesting_grules", lambda *_: rules)
    got = {(r.tid, r.ann): (r.n_rules, r.best_confidence, r.rules) for r in methods.evidence(spark, "").collect()}
    assert got == {
        (1, "x"): (2, 1.0, "a:1 0.040000 1.000000 20.000000 inf|b:1&c:2 0.019000 0.950000 38.000000 19.500000"),
        (2, "y"): (1, 0.75, "b:1 0.003000 0.750000 150.000000 3.980000"),
    }


def test_evidence_equals_its_sql(spark):
    rows = _against_sql(spark, "evidence")
    assert rows and all(len(r.rules.split("|")) == r.n_rules for r in rows)
    assert all(len(one.split(" ")) == 5 for r in rows for one in r.rules.split("|"))
