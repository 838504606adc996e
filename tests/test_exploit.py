"""Recommendations, classes, propagation, streams and catalogue."""
import pytest
from pyspark.sql import functions as F

from annocorr.functions.measures import with_measures
from annocorr.operators import algebra as alg
from annocorr.operators import generalize as g
from annocorr.operators import recommend as rec
from annocorr.streaming import stream as st

GENES = [(1, "F1", 101), (2, "F1", 105), (3, "F1", 101), (4, "F2", 105), (5, "F2", 102)]
MARKS = [(1, "flag"), (2, "flag"), (2, "red"), (4, "red"), (1, "shift")]


@pytest.fixture(scope="module")
def genes(spark):
    from annocorr.operators.mining import itemize

    r = spark.createDataFrame(GENES, "tid long, family string, exp int")
    a = spark.createDataFrame(MARKS, "tid long, ann string")
    rules = with_measures(spark.createDataFrame([("d2a", "family:F1", "flag", 2, 3, 2, 5), ("d2a", "exp:101", "shift", 1, 2, 1, 5), ("d2a", "exp:105", "red", 2, 2, 2, 5), ("d2a", "exp:101&family:F1", "shift", 1, 2, 1, 5)], "kind string, lhs string, rhs string, n_both long, n_lhs long, n_rhs long, n_total long"))
    return r, itemize(r, ["family", "exp"]), a, rules


def test_matchers_agree_and_find_what_is_missing(spark, genes):
    r, t, a, rules = genes
    from annocorr.operators.mining import item_dictionary

    rows = lambda df: sorted(map(tuple, df.select("tid", "rule_id", "ann").collect()))
    want = rows(rec.match_scan(t, rules))
    assert rows(rec.match_indexed(t, rules)) == want == rows(rec.match_anchor(t, rules, item_dictionary(t)))
    assert {(x.tid, x.ann) for x in rec.recommend_for(t, rules, a).collect()} == {(3, "flag"), (3, "shift")}
    assert [x.tid for x in rec.search_missing(r, a, "family:F1", "flag").collect()] == [3]
    assert sorted(map(tuple, st.recommend_on_insert(st.stream_of(t, 2), rules, a).collect())) == sorted(map(tuple, rec.recommend_for(t, rules, a).collect()))


def test_states(spark, genes):
    _, t, a, rules = genes
    recs = rec.recommend_for(t, rules, a)
    recs = rec.decide(recs, spark.createDataFrame([(3, "flag", True)], "tid long, ann string, accept boolean"))
    diff = rules.select("rule_id", F.lit("invalid").alias("change"))
    after = rec.sync_recommendations(recs, diff, t, rules, a).collect()
    assert {(x.ann, x.status) for x in after} == {("flag", "approved"), ("shift", "withdrawn")}
    assert [tuple(x) for x in rec.accepted_delta(recs).collect()] == [(3, "flag")]
    assert rec.evidence(recs, rules).where("ann = 'shift'").first()["n_rules"] == 2


def test_classes_once_and_without_ancestors(spark):
    att = spark.createDataFrame([(1, "com:wrong a"), (1, "com:incorrect b"), (1, "com:note"), (2, "com:wrong a")], "tid long, ann string")
    lab = spark.createDataFrame([("com:wrong a", "Invalidation"), ("com:incorrect b", "Invalidation"), ("com:note", "Others")], "ann string, class string")
    wide = g.generalized_attachments(att, lab)
    assert sorted(x.ann for x in wide.where("tid = 1").collect()) == ["class:Invalidation", "com:incorrect b", "com:note", "com:wrong a"]
    txn = spark.createDataFrame([(1, ["a:1"]), (2, ["a:1"])], "tid long, items array<string>")
    from annocorr.functions.measures import Fraction

    got = g.mine_generalized(txn, att, lab, min_support=Fraction(1, 2), min_confidence=Fraction(1, 2)).collect()
    assert ("a2a", "com:wrong a", "com:incorrect b") in {(r.kind, r.lhs, r.rhs) for r in got}
    assert not any({"class:Invalidation"} & {*r.lhs.split("&"), r.rhs} and "com:wrong a" in {*r.lhs.split("&"), r.rhs} for r in got)


def test_refinement_learns(spark):
    texts = [(f"{p} {i}", c) for c, p in (("Invalidation", "wrong value"), ("Question", "why is that"), ("Others", "note")) for i in range(60)]
    _, trace = g.refine(spark.createDataFrame(texts, "text string, true_class string"), alpha=20, beta=20, target=2.0, max_iter=2)
    rows = trace.collect()
    assert len(rows) == 2 and rows[-1].accuracy >= 0.9


def test_propagation(spark, genes):
    r, _, a, _ = genes
    f = alg.AnnotatedFrame.of(r, a.withColumn("col", F.when(F.col("ann") == "red", "exp")))
    assert f.filter("tid = 2").select("tid").flat().first()["anns"] == "flag"
    assert {x.family: x.anns for x in f.group_by("family", n=F.count(F.lit(1))).flat().collect()} == {"F1": "flag|red|shift", "F2": "red"}
    assert f.select("family").distinct().df.count() == 2
    assert f.except_(f.filter("family = 'F1'")).df.count() == 2 and f.intersect(f).df.count() == 5
    with pytest.raises(ValueError):
        alg.add_annotation(r, value="x", link="y")


def test_hierarchy_cycle_is_refused(spark):
    with pytest.raises(ValueError):
        g.closure(spark.createDataFrame([("a", "b"), ("b", "a")], "node string, parent string"))


def test_catalogue_matches_sql(spark):
    """A few queries against their SQL at the smallest scale."""
    import os

    import duckdb

    import __spark_entry__ as e

    d = "/root/testdata/sf0.001"
    if not os.path.isdir(d):
        pytest.skip("tables are not here")
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "events"):
        con.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
    for name in ("annotation_stats", "interesting_rules", "join_asof_annotation", "stream_tumbling"):
        df = e.queries()[name](spark, d)
        rel = con.sql(e.oracle_sql()[name])
        cols = sorted(df.columns)
        assert sorted(rel.columns) == cols
        at = [rel.columns.index(c) for c in cols]
        assert sorted(str([r[c] for c in cols]) for r in df.collect()) == sorted(str([x[i] for i in at]) for x in rel.fetchall())
