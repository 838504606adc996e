"""Columns of the caller's that bear the names of results or steps, rows that repeat, long texts, one worker without the package."""
import hashlib
import random
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from annocorr.llm import line_dedup, mixing, ngram_join, suffix_dedup, surrogates
from annocorr.llm.base import durable

NAMES = ["size", "source_size", "target", "taken", "passes", "_h", "_p", "_b", "_d", "_t", "_lines", "_lost", "_dropped", "row", "n_entities", "_m", "_a", "_n", "n_bytes", "kept", "b", "d", "t", "cuts", "o"]


@pytest.fixture(scope="module")
def crowded(spark):
    r, line = random.Random(9), "A line of more than forty characters that comes again."
    rows = [(i, " ".join(r.choice("abcdefgh") * 3 + str(r.randrange(50)) for _ in range(r.choice([4, 60, 300]))) + f"\n{line}" * (i % 3 == 0), "en", f"s{i % 3}", 5) for i in range(30)]
    rows += [rows[3], rows[3], (40, None, None, None, None), (41, "", "en", "s0", 0), (42, "calm " * 90_000 + "end", "en", "s1", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return docs.select("*", *[F.concat(F.lit(f"{c}-"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias(c) for c in NAMES])


@pytest.mark.parametrize("name,call,results", [
    ("lines", line_dedup.drop_repeated_lines, {"_lines", "_dropped"}), ("mix", mixing.mix, set(mixing.RESULTS)), ("suffix", suffix_dedup.remove_repeats, {"n_bytes", "kept"}),
    ("surrogates", lambda d: surrogates.replace_entities(d, "k"), {"n_entities"}),
])
def test_operators_keep_the_callers_columns(crowded, name, call, results):
    out = call(crowded)
    assert out.count() == crowded.count() and len(set(out.columns)) == len(out.columns)
    for r in out.select("doc_id", *[c for c in NAMES if c not in results]).collect():
        assert all(r[c] == f"{c}-{r.doc_id}" for c in NAMES if c not in results)


def test_stages_keep_the_callers_columns(spark, crowded):
    docs = crowded
    for name, stage in cp.STAGES[1:-1]:
        docs = durable(stage(spark, docs, ""), name)
        assert docs.columns == crowded.columns
        assert docs.where(" OR ".join(f"`{c}` <> concat('{c}-', doc_id)" for c in NAMES)).count() == 0
    assert cp.pack(spark, docs, "").count() >= docs.select("doc_id").distinct().count() - 2


def test_rows_of_one_id_count_for_themselves(spark):
    text = [" ".join(f"{w}{i}" for i in range(60)) for w in ("river", "stone", "cloud")]
    rows = [(1, text[0]), (1, text[1]), (2, text[1]), (None, text[2]), (3, text[2] + " more"), (None, text[0])]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").coalesce(1)
    kept = [r.text for r in cp.near_duplicates(spark, docs, "").collect()]
    assert len(kept) == 3 and {t.split()[0] for t in kept} == {"river0", "stone0", "cloud0"}


def test_one_id_with_two_texts_is_one_node(spark):
    text = [" ".join(f"{w}{i}" for i in range(60)) for w in ("river", "stone", "cloud")]
    rows = [(5, text[0]), (5, text[1]), (2, text[1] + " end"), (9, text[0]), (7, text[2])]
    got = {(r.doc_id, r.component_id) for r in ngram_join.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(5, 2), (2, 2), (9, 2), (7, 7)}


def test_larger_maps_fold_onto_smaller(spark):
    import numpy as np

    rng = np.random.default_rng(2)
    rows = []
    for size in (15, 16, 17, 64, 129, 500):
        for _ in range(8):
            a = np.unique(rng.integers(0, 2**63, size, dtype=np.uint64))
            b = np.unique(np.concatenate((a[: len(a) - rng.integers(0, size // 3 + 1)], rng.integers(0, 2**63, rng.integers(0, size // 3 + 1), dtype=np.uint64))))
            both = len(np.intersect1d(a, b))
            rows.append((len(a), ngram_join.bitmap(a).tolist(), *ngram_join.bitmap(a, 512).tolist(), len(b), ngram_join.bitmap(b).tolist(), *ngram_join.bitmap(b, 512).tolist(), both * 10 >= (len(a) + len(b) - both) * 8))
    side = lambda p: f"{p}n long, {p}m array<long>, " + ", ".join(f"{p}{i} long" for i in range(8))
    df = spark.createDataFrame(rows, f"{side('x')}, {side('y')}, linked boolean")
    as_struct = lambda p: F.struct(F.col(f"{p}n").alias("n_shingles"), F.col(f"{p}m").alias("map"), *[F.col(f"{p}{i}").alias(f"m{i}") for i in range(8)]).alias(p)
    got = df.select(as_struct("x"), as_struct("y"), "linked").select("linked", ngram_join._may_link("x", "y", 8, 10).alias("may")).collect()
    assert all(r.may for r in got if r.linked) and any(r.linked for r in got) and any(not r.may for r in got)


@pytest.mark.parametrize("classes", [1, 512])
def test_passages_against_brute_force(spark, classes):
    r = random.Random(6)
    word = lambda: "w%d" % r.randrange(400)
    passages = [[word() for _ in range(n)] for n in (12, 9, 20)]
    rows = []
    for i in range(24):
        text = [word() for _ in range(r.randrange(0, 30))]
        for p in passages[: i % 4]:
            text += p + [word() for _ in range(r.randrange(0, 6))]
        rows.append((i, (" " if i % 2 else "\n ").join(w.upper() if i % 5 == 0 else w for w in text)))
    rows += [(30, "z1 z2 z3 z4 z5 z6 z7 z8 z9 z10 z11 z12 " * 2), (31, rows[3][1]), (32, None)]
    docs = suffix_dedup.keyed(spark.createDataFrame(rows, "doc_id long, text string"))
    cuts = suffix_dedup.covered(docs.select("d", "t", "b"), 400, classes, 10)
    got = {x.doc_id: {k for a, z in (x.passages or ()) for k in range(a, z)} for x in docs.join(cuts, ["d", "t"], "left").select("doc_id", "passages").collect()}
    words, at = {i: (t or "").lower().split() for i, t in rows}, {}
    for i, w in words.items():
        for k in range(len(w) - 9):
            at.setdefault(tuple(w[k : k + 10]), set()).add(i)
    for i, w in words.items():
        want = {k + j for k in range(len(w) - 9) if len(at[tuple(w[k : k + 10])]) > 1 for j in range(10)}
        assert got[i] == want, i


def test_workers_need_no_copy_of_the_package(tmp_path):
    """Driver with the package on its path alone; the classifiers and the suffix dedup run."""
    code = f"""
import sys; sys.path.insert(0, {str(cp.__file__.rsplit('/', 1)[0])!r})
from pyspark.sql import SparkSession
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
from annocorr.llm import nbsvm, suffix_dedup, toxicity
d = s.createDataFrame([(i, "calm river " * (i % 9 + 1) + ("you idiot " * (i % 2)) + "x" * 500) for i in range(60)], "doc_id long, text string")
l = d.selectExpr("doc_id", "cast(doc_id % 2 as int) quality", "cast(doc_id % 2 as int) toxic")
print("rows", nbsvm.classify(d, l).agg({{"score": "count"}}).first()[0], toxicity.classify(d, l).agg({{"score": "count"}}).first()[0], suffix_dedup.digest(d).agg({{"n_removed": "count"}}).first()[0])
"""
    run = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={k: v for k, v in __import__("os").environ.items() if k != "PYTHONPATH"}, capture_output=True, text=True, timeout=240)
    assert "rows 60 60 60" in run.stdout, run.stderr[-1500:]
