"""Registered queries of this subpackage, and their SQL where SQL can say the same."""
from __future__ import annotations

from . import ann_scan, hnsw_dedup, line_dedup, mixing, nbsvm, ngram_join, packing, suffix_dedup, surrogates, toxicity
from .base import table


def op2_toxicity(spark, sf_dir):
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op1_ann_scan(spark, sf_dir):
    return ann_scan.digest(table(spark, sf_dir, "embeddings"))


def op4_hnsw_near_dedup(spark, sf_dir):
    return hnsw_dedup.digest(table(spark, sf_dir, "embeddings"))


def op3_best_fit_packing(spark, sf_dir):
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op5_mixing(spark, sf_dir):
    return mixing.digest(table(spark, sf_dir, "documents"))


def op6_ngram_jaccard(spark, sf_dir):
    return ngram_join.digest(table(spark, sf_dir, "documents"))


def op7_suffix_dedup(spark, sf_dir):
    return suffix_dedup.digest(table(spark, sf_dir, "documents"))


def op8_pii_surrogates(spark, sf_dir):
    return surrogates.digest(table(spark, sf_dir, "documents"))


def op9_quality(spark, sf_dir):
    return nbsvm.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_line_dedup(spark, sf_dir):
    return line_dedup.digest(table(spark, sf_dir, "documents"))


OP10_SQL = """
WITH lines AS (
  SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents
), long AS (
  SELECT doc_id, i, l[i] AS line FROM lines, unnest(generate_series(1, len(l))) AS g(i)
), keyed AS (
  SELECT doc_id, i, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM long
), hot AS (
  SELECT k, max(doc_id) AS keeper FROM keyed WHERE length(k) >= 40 GROUP BY k HAVING count(DISTINCT doc_id) >= 5
), marked AS (
  SELECT doc_id, i, line, hot.k IS NOT NULL AND doc_id <> keeper AS lost FROM keyed LEFT JOIN hot USING (k)
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (lost) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT lost), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

OP6_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\x20\x09-\x0D]+') AS l FROM documents
), s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(l) < 3 THEN array_to_string(l, ' ') ELSE array_to_string(l[i : i + 2], ' ') END AS g
  FROM w, unnest(generate_series(1, greatest(len(l) - 2, 1))) AS x(i) WHERE len(l) > 0
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), pairs AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2
), links AS (
  SELECT a, b FROM pairs JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * i >= 90 * (na.n + nb.n - i)
), reach AS (
  SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a
)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, r.c AS component_id
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT a, min(b) AS c FROM reach GROUP BY a) r ON r.a = d.doc_id
"""

QUERIES = {"op1_ann_scan": op1_ann_scan, "op4_hnsw_near_dedup": op4_hnsw_near_dedup, "op2_toxicity": op2_toxicity, "op3_best_fit_packing": op3_best_fit_packing, "op5_mixing": op5_mixing, "op6_ngram_jaccard": op6_ngram_jaccard, "op7_suffix_dedup": op7_suffix_dedup, "op8_pii_surrogates": op8_pii_surrogates, "op9_quality": op9_quality, "op10_line_dedup": op10_line_dedup}
ORACLE_SQL = {"op6_ngram_jaccard": OP6_SQL, "op10_line_dedup": OP10_SQL}
