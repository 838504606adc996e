"""Mining, measures and maintenance against plain Python on small relations."""
import itertools
import random

import pytest
from pyspark.sql import functions as F

from annocorr.functions.measures import Fraction, interesting, with_measures
from annocorr.operators import maintenance as mt
from annocorr.operators import mining as m

ALPHA, GAMMA = Fraction(2, 10), Fraction(6, 10)


def relation(seed: int, n: int = 20):
    r = random.Random(seed)
    items = {t: sorted(f"{c}:{r.randrange(2)}" for c in "abc") for t in range(n)}
    att = {(t, x) for t in items for x in "pqrs" if r.random() < (0.8 if items[t][0] == "a:1" else 0.25)}
    return items, att


def frames(spark, items, att):
    t = spark.createDataFrame(sorted(items.items()), "tid long, items array<string>")
    a = spark.createDataFrame(sorted(att), "tid long, ann string")
    return t, a


def brute(items, att, max_len=2, alpha=ALPHA, gamma=GAMMA):
    n, anns = len(items), {t: {a for u, a in att if u == t} for t in items}
    out = {}
    every = sorted({a for _, a in att})
    has = lambda t, xs: set(xs) <= set(items[t]) | {"@" + a for a in anns[t]}
    count = lambda xs: sum(has(t, xs) for t in items)
    data = sorted({i for v in items.values() for i in v})
    for kind, pool, tag in (("d2a", data, ""), ("a2a", every, "@")):
        for k in range(1, max_len + 1):
            for lhs in itertools.combinations(pool, k):
                for rhs in every:
                    if kind == "a2a" and rhs in lhs:
                        continue
                    x = [tag + i for i in lhs]
                    nb, nl = count([*x, "@" + rhs]), count(x)
                    if nb and nb * alpha.den >= alpha.num * n and nb * gamma.den >= gamma.num * nl:
                        out[kind, "&".join(lhs), rhs] = (nb, nl, count(["@" + rhs]), n)
    return out


def found(rules):
    return {(r.kind, r.lhs, r.rhs): (r.n_both, r.n_lhs, r.n_rhs, r.n_total) for r in rules.collect()}


@pytest.mark.parametrize("seed", [1, 2])
def test_mining_equals_brute_force(spark, seed):
    items, att = relation(seed)
    t, a = frames(spark, items, att)
    assert found(m.mine_rules(t, a, None, ALPHA, GAMMA)) == brute(items, att)
    assert found(mt.build_state(t, a, ALPHA, GAMMA).rules()) == brute(items, att)


def test_tree_miner_and_elimination_agree(spark):
    items, att = relation(3)
    t, a = frames(spark, items, att)
    want = {k: v for k, v in brute(items, att).items() if k[0] == "d2a"}
    assert found(m.mine_fptree(t, a, len(items), ALPHA, GAMMA)) == want
    assert found(m.rules_d2a(t, a, m.mine_d2a(t, a, len(items), ALPHA, eliminate=False), len(items), GAMMA)) == want


@pytest.mark.parametrize("seed", [4, 5])
def test_delta_equals_mining_again(spark, seed):
    items, att = relation(seed)
    held = set(random.Random(seed).sample(sorted(att), 8))
    t, a = frames(spark, items, att - held)
    s = mt.build_state(t, a, ALPHA, GAMMA)
    # Old attachments and a repeated row in the batch must not count.
    batch = spark.createDataFrame(sorted(held) + sorted(held)[:2] + sorted(att - held)[:3], "tid long, ann string")
    s2 = mt.apply_delta(s, batch)
    assert found(s2.rules()) == brute(items, att)
    diff = mt.delta_roles(s.rules(), s2.rules(), mt.clean_delta(s, batch))
    assert mt.check_effects(diff, "case3").agg(F.sum("n_violations")).first()[0] in (0, None)


def test_two_annotations_turn_frequent_together(spark):
    items = {t: ["a:1"] for t in range(10)}
    t, a = frames(spark, items, {(9, "z")})
    s = mt.build_state(t, a, ALPHA, GAMMA)
    batch = spark.createDataFrame([(1, "p"), (1, "q"), (2, "p"), (2, "q")], "tid long, ann string")
    got = found(mt.apply_delta(s, batch).rules())
    assert ("a2a", "p", "q") in got and ("a2a", "q", "p") in got


def test_new_tuples(spark):
    items, att = relation(6, 24)
    old = {k: v for k, v in items.items() if k < 16}
    t, a = frames(spark, old, {x for x in att if x[0] < 16})
    s = mt.build_state(t, a, ALPHA, GAMMA)
    nt, na = frames(spark, {k: v for k, v in items.items() if k >= 16}, {x for x in att if x[0] >= 16})
    assert found(mt.apply_annotated(s, nt, na).rules()) == brute(items, att)
    bare = mt.apply_unannotated(s, nt)
    want = brute(items, {x for x in att if x[0] < 16})
    assert found(bare.rules()) == want
    # And a batch of annotations after it: stored patterns were kept current.
    assert found(mt.apply_delta(bare, na).rules()) == brute(items, att)


def test_measures(spark):
    r = spark.createDataFrame([("d2a", "x:1", "p", 4, 4, 5, 20), ("d2a", "y:1", "p", 3, 4, 5, 20)], "kind string, lhs string, rhs string, n_both long, n_lhs long, n_rhs long, n_total long")
    a, b = with_measures(r).orderBy("lhs").collect()
    assert (a.confidence, a.lift, a.conviction, a.is_exact) == (1.0, 4.0, None, True)
    assert (b.support, b.confidence, b.lift, b.conviction) == (0.15, 0.75, 3.0, 3.0)
    assert [x.lhs for x in interesting(r, 4, 5).collect()] == ["x:1"]


def test_case_one_can_make_a_rule_interesting(spark):
    items = {t: ["a:1" if t < 5 else "a:0"] for t in range(20)}
    t, a = frames(spark, items, {(x, "p") for x in range(5)})
    s = mt.build_state(t, a, Fraction(1, 10), Fraction(9, 10))
    assert interesting(s.rules()).count() == 0
    more = spark.createDataFrame([(100 + i, ["a:0"]) for i in range(10)], "tid long, items array<string>")
    assert interesting(mt.apply_unannotated(s, more).rules()).count() == 1


def test_itemize_skips_null(spark):
    df = spark.createDataFrame([(1, None, "v:w&x"), (2, "é", None)], "tid long, a string, b string")
    assert [r["items"] for r in m.itemize(df, ["a", "b"]).orderBy("tid").collect()] == [["b:v:w&x"], ["a:é"]]
