"""Corpus operators lose nothing: cases in which an earlier form gave less than the whole result."""
import random
import re
import string

import numpy as np
import pyarrow as pa

from pyspark.sql import functions as F

from annocorr.llm import ann_scan, hnsw_dedup, ngram_join, surrogates


def test_no_link_is_lost_to_a_graph_that_misses_it(monkeypatch):
    """Few near copies among thousands; the graph finds none of them unless a query is one of a few."""
    rng = np.random.default_rng(5)
    x = rng.standard_normal((3000, 16))
    x[1500:1540] = x[1:41] + rng.standard_normal((40, 16)) * 0.01
    ids, within = np.arange(3000), hnsw_dedup.Graph.within
    blind = {tuple(v / np.sqrt((v * v).sum())) for v in np.concatenate((x[1:41], x[1500:1540]))}
    monkeypatch.setattr(hnsw_dedup.Graph, "_insert", lambda self, i, level, size: None)
    monkeypatch.setattr(hnsw_dedup.Graph, "within", lambda self, q, t, size: [] if tuple(q) in blind else within(self, q, t, size))
    unit = x / np.sqrt((x * x).sum(1))[:, None]
    true = (unit @ unit.T >= 0.98).sum(1) - 1
    assert 40 <= (true > 0).sum() <= 200
    count, edges = hnsw_dedup.shard_links(ids, x, np.ones(3000, int), ids, x, 0.98)
    assert count.tolist() == true.tolist()
    assert {tuple(sorted(e)) for e in edges} >= {(i, 1499 + i) for i in range(1, 41)}


def test_more_entities_than_first_surrogates(spark, monkeypatch):
    """16 surnames of four syllables for 60 people, 78 addresses of one letter for 100."""
    monkeypatch.setattr(surrogates, "SYLLABLES", {"latin": ["ba", "den"] * 8, "cyrillic": ["ба", "ден"] * 8})
    a = string.ascii_lowercase
    rows = [(i, f"Mr Qu{a[i % 26]}{a[i // 26]}") for i in range(60)] + [(100 + i, f"x@host{i}.org") for i in range(100)]
    got = {r.doc_id: r.text for r in surrogates.replace_entities(spark.createDataFrame(rows, "doc_id long, text string"), "k").collect()}
    assert len(set(got.values())) == 160 and not set(got.values()) & {t for _, t in rows}


def test_spellings_of_one_entity_share_a_surrogate(spark):
    text = "Mr Smith, Mr. Smith and Mr John Smith; John Smith came, Smith's SMITH smith Smithson. +1 202-555-0171 or (202) 555-0171. Г-н Иван Котов, Котов"
    out = surrogates.replace_entities(spark.createDataFrame([(1, text), (2, "Smith and John stay here, Mrs Smith")], "doc_id long, text string"), "k").collect()
    got = {r.doc_id: r.text for r in out}
    m = re.fullmatch(r"Mr (\w+), Mr\. (\w+) and Mr (\w+) (\w+); (\w+) (\w+) came, (\w+)'s (\w+) smith Smithson\. \+1 (\d{3}-\d{3}-\d{4}) or (\(\d{3}\) \d{3}-\d{4})\. Г-н (\w+) (\w+), (\w+)", got[1]).groups()
    assert len({m[0], m[1], m[3], m[5], m[6], m[7].capitalize()}) == 1 and m[7].isupper() and m[2] == m[4] and m[11] == m[12]
    assert not {"Smith", "John"} & set(m) and re.sub(r"\D", "", m[8]) == re.sub(r"\D", "", m[9]) != "2025550171"
    assert got[2] == f"{m[0]} and John stay here, Mrs {m[0]}"


def test_repeated_query_rows_keep_all_neighbours(spark):
    rng = np.random.default_rng(7)
    rows = [(i, rng.standard_normal(8).tolist()) for i in range(60)]
    got = ann_scan.digest(spark.createDataFrame(rows + [rows[20]], "vec_id long, embedding array<double>")).where("query_id = 20").collect()
    assert len({r.vec_id for r in got}) == len(got) == 20


def test_queries_of_a_list_are_compared_together():
    rng = np.random.default_rng(3)
    x, k = rng.standard_normal((1200, 40)), 20
    x[100:160] = x[5]
    ids, asked = np.arange(1200), np.arange(0, 1200, 20)
    near, got = np.full((60, k), np.inf), [set() for _ in asked]
    for lo in range(0, 1200, 400):  # one call for all queries
        for r, c in zip(*ann_scan.scan(ids[lo : lo + 400], x[lo : lo + 400], asked, x[asked], near, k)):
            got[r].add(c + lo)
    far = ((x[asked][:, None] - x) ** 2).sum(2)
    far[np.arange(60), asked] = np.inf
    want = np.argsort(far, axis=1, kind="stable")[:, :k]
    hit = [len({far[i, c] for c in got[i]} & {far[i, c] for c in want[i]}) / len({far[i, c] for c in want[i]}) for i in range(60)]
    assert np.mean(hit) > 0.97 and all(q not in g for q, g in zip(asked, got))
    assert ann_scan.packed(np.array([3, 4, 0, 9, 1, 2]), 8).tolist() == [0, 0, 0, 1, 2, 2]


def test_hub_comparison_makes_rows_of_possible_links_only(spark):
    rng = np.random.default_rng(5)
    base = np.unique(rng.integers(0, 1 << 62, 300).astype(np.uint64))
    sets = [np.unique(np.concatenate((base[rng.random(len(base)) > share], rng.integers(0, 1 << 62, int(share * 300)).astype(np.uint64)))) for share in (0.05, 0.3) * 20] + [base[:90], base[:280]]
    rows = [(1, i % 3, i, i % 4, len(s), *ngram_join.bitmap(s, 64 * ngram_join.BRIEF).tolist(), ngram_join.bitmap(s).tolist()) for i, s in enumerate(sets)]
    names = "hub long, piece int, id long, c long, n_shingles long, " + "".join(f"m{i} long, " for i in range(ngram_join.BRIEF)) + "map array<long>"
    df = spark.createDataFrame(rows, names)
    spread = df.withColumn("other", F.explode(F.array(*map(F.lit, range(3))))).withColumn("low", F.least("piece", "other")).withColumn("high", F.greatest("piece", "other"))
    pairs = [(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if i % 4 != j % 4]
    linked = {(i, j) for i, j in pairs if (both := len(np.intersect1d(sets[i], sets[j]))) * 10 >= 8 * (len(sets[i]) + len(sets[j]) - both)}
    x, y = df.alias("x"), df.alias("y")
    allowed = {(r.a, r.b) for r in x.join(y, F.expr("x.id < y.id AND x.c <> y.c")).where(ngram_join._may_link("x", "y", 8, 10)).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).collect()}
    for given in (spread, df.withColumn("low", F.lit(0)).withColumn("high", F.lit(0))):
        got = [(r.a, r.b) for r in ngram_join.across_components(given, 8, 10).collect()]
        assert len(got) == len(set(got)) and set(got) == allowed and linked and linked <= set(got) and len(got) < len(pairs) / 2


def test_sets_meet_the_hub_of_their_keys_alone(spark, monkeypatch):
    """Runs of near copies: pairs are those of a key with its smallest id, not every set of a run with all hubs of the run's."""
    r = random.Random(8)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(160):
        t = list(base)
        for _ in range(r.randrange(1, 4)):
            t[r.randrange(60)] = f"x{r.randrange(10**6)}"
        rows.append((i, " ".join(t)))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    steps, durable = {}, ngram_join.durable

    def noted(df, name):
        out = durable(df, name)
        if name == "hub-pairs":
            steps[name] = {(x.a, x.b) for x in out.collect()}
        return out

    monkeypatch.setattr(ngram_join, "durable", noted)
    ngram_join.link_components(docs, 5, 8, 10).count()
    under: dict[int, set[int]] = {}
    for (i, _), s in zip(rows, ngram_join.shingle_sets(pa.array([t for _, t in rows]), 5)):
        for key in (ngram_join.filing_keys(s, ngram_join.Tiles(8, 10)).view(np.int64) & ((1 << 48) - 1)).tolist():
            under.setdefault(key, set()).add(i)
    assert steps["hub-pairs"] == {(min(ids), i) for ids in under.values() for i in ids if i != min(ids)}
