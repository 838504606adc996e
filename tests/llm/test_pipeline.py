"""The pipeline's stages, each on what the one before kept."""
import random

import pytest

import corpus_pipeline as cp
from annocorr.llm.base import WORD, durable


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    r, path = random.Random(4), str(tmp_path_factory.mktemp("sf"))
    words = ["calm", "green", "river", "stone", "light", "house", "garden", "table"]
    rows, lab = [], []
    for i in range(120):
        good = i % 6 != 0
        t = " ".join(r.choice(words) + str(r.randrange(40)) for _ in range(40))
        rows.append((i, t if good else t.upper().replace(" ", "!! "), "en", f"s{i % 4}", len(t)))
        lab.append((i, int(good), 0))
    rows += [(200 + i, rows[1][1] + f" end{i}", "en", "s1", 1) for i in range(5)] + [(300, None, None, None, None), (301, "", "en", "s0", 0), (302, rows[2][1], "en", "s2", 3), (302, rows[2][1], "en", "s2", 3)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(lab, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns, kept = docs.columns, {}
    for name, stage in cp.STAGES[:-1]:
        docs = durable(stage(spark, docs, folder), name)
        assert docs.columns == columns
        kept[name] = [r.doc_id for r in docs.select("doc_id").collect()]
    good = {i for i in range(120) if i % 6}
    assert good <= set(kept["quality"]) and not (set(range(120)) - good) & set(kept["quality"])
    assert good == set(kept["near_dedup"]) & set(range(120)) and not set(kept["near_dedup"]) & {200, 201, 202, 203, 204, 302}
    assert len(kept["near_dedup"]) == len(set(kept["near_dedup"]))
    packed = cp.pack(spark, docs, folder)
    assert packed.agg({"n_tokens": "sum"}).first()[0] == docs.selectExpr(f"sum(coalesce(regexp_count(text, r'{WORD}'), 0))").first()[0]


def test_empty(spark, folder, tmp_path):
    docs = spark.read.parquet(f"{folder}/documents.parquet").limit(0)
    for name, stage in cp.STAGES:
        docs = durable(stage(spark, docs, folder), name)
        assert docs.count() == 0
