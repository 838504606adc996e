"""Counting within workers: equal to plain Python, and no hit or pattern instance goes through a shuffle."""
import itertools
import random
from collections import Counter

from pyspark.sql import functions as F

from annocorr.functions import tally as ty
from annocorr.operators import maintenance as mt
from annocorr.operators import mining as m
from annocorr.operators import recommend as rec


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_tally_equals_plain_counts(spark, monkeypatch):
    monkeypatch.setattr(ty, "RUN_KEYS", 7)
    r = random.Random(1)
    rows = [(r.choice(["p", "q", None]), sorted(r.sample("abcdefgh", r.randrange(6)))) for _ in range(60)] + [("p", None), ("q", ["a", None, "b"])]
    df = spark.createDataFrame(rows, "ann string, rest array<string>")
    for by, k, wanted in ((["ann"], 1, None), (["ann"], 2, None), ([], 3, None), ([], 2, ["a", "c", "é"])):
        want = Counter()
        for ann, rest in rows:
            want.update((*([ann] if by else []), c) for c in itertools.combinations([x for x in rest or [] if x is not None and (wanted is None or x in wanted)], k))
        got = m.summed(ty.tally(df, by, k, wanted), by).collect()
        assert {(*(x[c] for c in by), tuple(x["pattern"])): x["n"] for x in got} == want


def test_wide_codes_are_counted_apart():
    import numpy as np

    cols, n = ty.counted([np.array([5, 5, 1]), np.array([2, 2, 2]), np.array([0, 0, 7])], [1 << 31] * 3)
    assert sorted(zip(*map(list, cols), n)) == [(1, 2, 7, 1), (5, 2, 0, 2)]


def test_index_lookup_shuffles_no_hit(spark, monkeypatch):
    monkeypatch.setattr(ty, "RUN_KEYS", 3)
    tuples = spark.createDataFrame([(1, ["a", "b", "c"]), (2, ["a"]), (3, ["b", "c"]), (4, []), (5, None)], "tid long, items array<string>")
    rules = spark.createDataFrame([("r1", "a", "p"), ("r2", "a&b", "p"), ("r3", "b&c", "q"), ("r4", "a&d", "q")], "rule_id string, lhs string, rhs string")
    want = {(1, "r1", "p"), (2, "r1", "p"), (1, "r2", "p"), (1, "r3", "q"), (3, "r3", "q")}
    hits = rec.match_indexed(tuples, rules)
    assert sorted(map(tuple, hits.collect())) == sorted(want)
    assert "Exchange" not in plan(hits)
    monkeypatch.setattr(rec, "INDEX_RECORDS", 0)
    assert sorted(map(tuple, rec.match_indexed(tuples, rules).collect())) == sorted(want)
    assert rec.match_indexed(tuples, rules.where("false")).count() == 0


def test_written_steps_are_not_written_again_and_the_index_waits(spark, monkeypatch):
    t = m.step(spark.createDataFrame([(i, ["a:1"]) for i in range(6)], "tid long, items array<string>"), "t")
    a = m.step(spark.createDataFrame([(i, "p") for i in range(4)], "tid long, ann string"), "a")
    s = mt.build_state(t, a, single=True)
    assert s.txn is t and s.att is a and s.index is None
    assert s.rules().count() == 0
    more = mt.apply_annotated(s, spark.createDataFrame([(7, ["a:1"])], "tid long, items array<string>"), spark.createDataFrame([(7, "p")], "tid long, ann string"))
    assert more.index is None and more.total == 7
    assert mt.apply_delta(more, spark.createDataFrame([(5, "p"), (4, "p")], "tid long, ann string")).rules().select("n_both", "n_lhs").first() == (7, 7)
    assert sorted(x["tid"] for x in more.indexed().select(F.col("tid")).collect()) == [0, 1, 2, 3, 7]
