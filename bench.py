"""Headline timings at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Mining with and without classes, the held-out batch against mining again, and rule matching with and without index
over growing rule sets; plus, where present, some corpus operators.
"""
from __future__ import annotations

import json
import os
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session():
    from pyspark.sql import SparkSession

    s = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
    spark = s.config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(f) -> float:
    t = time.time()
    f()
    return round(time.time() - t, 3)


def synthetic_rules(spark, base, n: int):
    """The mined rules padded to ``n`` with left sides of two data items drawn by hash."""
    from pyspark.sql import functions as F

    items = base.select(F.explode("items").alias("i")).distinct()
    pairs = items.alias("x").join(items.alias("y"), F.col("x.i") < F.col("y.i")).select(F.concat_ws("&", "x.i", "y.i").alias("lhs"))
    many = pairs.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(9)))).orderBy(F.xxhash64("lhs", "k")).limit(n)
    return many.select(F.sha2(F.concat_ws("|", "lhs", "k"), 256).alias("rule_id"), "lhs", F.concat(F.lit("made:"), "k").alias("rhs"))


def main() -> None:
    from pyspark.sql import functions as F

    from annocorr.functions.measures import Fraction, interesting
    from annocorr.operators import generalize as g
    from annocorr.operators import maintenance as mt
    from annocorr.operators import mining as m
    from annocorr.operators import recommend as rec
    from annocorr.plans import base as b
    from annocorr.sources.io import durable

    spark, d, out = session(), SF_DIR, {}
    out["fixtures"] = timed(lambda: (b.txn(spark, d), b.att(spark, d), b.labels(spark, d)))
    t, a, lab = b.txn(spark, d), b.att(spark, d), b.labels(spark, d)
    out["discover_raw"] = timed(lambda: interesting(m.mine_rules(t, a)).count())
    out["discover_generalized"] = timed(lambda: interesting(g.mine_generalized(t, a, lab)).count())
    out["discover_loosest"] = timed(lambda: interesting(g.mine_generalized(t, a, lab, min_support=Fraction(1, 1000), min_confidence=Fraction(80, 100))).count())
    for per_mille in (2, 3, 4):
        out[f"discover_support_{per_mille}"] = timed(lambda: interesting(g.mine_generalized(t, a, lab, min_support=Fraction(per_mille, 1000))).count())  # noqa: B023
    out["discover_tree"] = timed(lambda: m.mine_fptree(t, a, t.count()).count())
    # Held-out batches of four sizes on three relation sizes, against mining again (B1) and delete-and-reinsert (B2).
    for share in (20, 40, 100):
        tt, aa = t.where(F.col("tid") % 100 < share), a.where(F.col("tid") % 100 < share)
        largest = durable(b.held_out_delta(aa, 1600), "bench-delta")
        state, after = mt.build_state(tt, aa.join(largest, ["tid", "ann"], "left_anti")), None
        for n in (200, 400, 800, 1600):
            batch = durable(b.held_out_delta(largest, n), "bench-batch")
            made: list = []
            out[f"delta_{share}pct_{n}"] = timed(lambda: made.append(mt.apply_delta(state, batch)) or made[0].rules().count())  # noqa: B023
            after = made[0]
        full = m.mine_rules(tt, aa)
        out[f"full_{share}pct"] = timed(lambda: full.count())  # noqa: B023
        keep = largest.select("tid").distinct()
        bare = mt.build_state(tt.join(keep, "tid", "left_anti"), aa.join(keep, "tid", "left_anti"))
        out[f"reinsert_{share}pct_1600"] = timed(lambda: mt.apply_annotated(bare, tt.join(keep, "tid", "left_semi"), aa.join(keep, "tid", "left_semi")).rules().count())  # noqa: B023
        cols = ["kind", "lhs", "rhs", "n_both", "n_lhs", "n_rhs"]
        out[f"differing_{share}pct_1600"] = full.select(cols).exceptAll(after.rules().select(cols)).count() + after.rules().select(cols).exceptAll(full.select(cols)).count()
    new = durable(t.where("tid % 1000 = 3"), "inserts")
    for n in (10, 100, 1000, 10_000):
        r = durable(synthetic_rules(spark, t, n), "made-rules")
        for name, f in (("anchor", rec.match_anchor), ("index", rec.match_indexed), ("scan", rec.match_scan)):
            runs = [timed(lambda: f(new, r).count()) for _ in range(10)]  # noqa: B023
            out[f"match_{name}_{n}"] = round(sum(runs) / len(runs), 3)
    try:
        from annocorr.llm.catalogue import QUERIES
    except ImportError:
        QUERIES = {}
    for name in ("op10_line_dedup", "op5_mixing", "op9_quality"):
        if name in QUERIES:
            out[name] = timed(lambda: QUERIES[name](spark, d).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "static discovery with classes", "value": out["discover_generalized"], "unit": "sec", "queries": out, "sf": os.path.basename(d.rstrip("/"))}))


if __name__ == "__main__":
    main()
