"""Queries for the methods, measures, baselines and workloads."""
from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.measures import MEASURES_SQL, Fraction, interesting, with_measures
from ..operators import algebra as alg
from ..operators import generalize as g
from ..operators import maintenance as mt
from ..operators import mining as m
from ..operators import recommend as rec
from ..sources import fixtures as fx
from ..sources.io import durable, table
from . import base as b
from .base import query
from .sql import GATT_SQL, KEYWORD_SQL, LABELS_SQL, RULES_INTERESTING, rules_query, rules_sql, with_base

COUNTS = ["kind", "lhs", "rhs", "n_both", "n_lhs", "n_rhs", "n_total"]
SHORT = ", ".join(COUNTS)
RELATED = "rel AS (SELECT ann AS x, 'class:' || class AS y FROM labels_of WHERE class <> 'Others' UNION ALL SELECT 'class:' || class, ann FROM labels_of WHERE class <> 'Others')"
GEN = dict(extra=f"{GATT_SQL}, {RELATED}", att="gatt", related="rel")


def _flat(df):
    return df.select(*COUNTS)


# ------------------------------------------------------------- storage and propagation
@query("add_annotation", with_base(" SELECT tid, NULL::VARCHAR AS col, 'check amount' AS ann, 'comment' AS kind FROM o9 WHERE status = 'F' AND price_band >= 8"))
def add_annotation(spark, d):
    return alg.add_annotation(b.relation(spark, d).where("status = 'F' AND price_band >= 8"), value="check amount")


@query("attach_cell", with_base(" SELECT tid, c AS col, 'link:http://example.org/a' AS ann, 'document' AS kind FROM o9, (VALUES ('priority'), ('segment')) v(c) WHERE nation = 'NATION_18' AND status = 'P' UNION ALL SELECT NULL, 'price_band', 'banded by 50000', 'comment'"))
def attach_cell(spark, d):
    cells = alg.add_annotation(b.relation(spark, d).where("nation = 'NATION_18' AND status = 'P'"), link="http://example.org/a", columns=["priority", "segment"])
    return cells.unionByName(alg.annotate_column(spark, "price_band", "banded by 50000"))


KIND = "CASE WHEN ann LIKE 'pub:%' OR ann LIKE 'ref:%' THEN 'document' WHEN ann LIKE 'flag:%' THEN 'image' ELSE 'comment' END"


@query("view_annotations", with_base(f" SELECT {KIND} AS kind, ann, count(*) AS n FROM att WHERE tid IN (SELECT tid FROM o9 WHERE nation = 'NATION_6' AND price_band = 1) GROUP BY 1, 2"))
def view_annotations(spark, d):
    a = b.att(spark, d).select("tid", F.lit(None).cast("string").alias("col"), "ann", F.expr(KIND).alias("kind"))
    return alg.view_annotations(a, b.relation(spark, d).where("nation = 'NATION_6' AND price_band = 1"))


ANNS = "coalesce((SELECT string_agg(ann, '|' ORDER BY ann) FROM (SELECT DISTINCT ann FROM att a WHERE a.tid = o9.tid)), '')"


def _framed(spark, d):
    return alg.AnnotatedFrame.of(b.relation(spark, d).select("tid", "status", "nation", "segment", "price_band"), b.att(spark, d))


@query("prop_filter", with_base(" SELECT o9.tid, status, coalesce(string_agg(DISTINCT ann, '|' ORDER BY ann), '') AS anns FROM o9 LEFT JOIN att USING (tid) WHERE nation = 'NATION_17' AND price_band = 2 GROUP BY 1, 2"))
def prop_filter(spark, d):
    return _framed(spark, d).filter("nation = 'NATION_17' AND price_band = 2").select("tid", "status").flat()


@query("prop_project", with_base(" SELECT o9.tid, nation, coalesce(string_agg(DISTINCT ann, '|' ORDER BY ann), '') AS anns FROM o9 LEFT JOIN (SELECT tid, ann FROM att WHERE ann LIKE 'pub:%' UNION ALL SELECT tid, 'nation cell' FROM o9 WHERE price_band = 0) c USING (tid) WHERE status = 'P' GROUP BY 1, 2"))
def prop_project(spark, d):
    r = b.relation(spark, d).where("status = 'P'").select("tid", "nation", "segment", "price_band")
    a = b.att(spark, d).where("ann LIKE 'pub:%'").withColumn("col", F.lit(None).cast("string"))
    low = r.where("price_band = 0").select("tid")
    cells = low.select("tid", F.lit("nation cell").alias("ann"), F.lit("nation").alias("col")).unionByName(low.select("tid", F.lit("segment cell").alias("ann"), F.lit("segment").alias("col")))
    return alg.AnnotatedFrame.of(r, a.unionByName(cells)).select("tid", "nation").flat()


@query("prop_join", with_base(" SELECT o9.tid, o9.nation, string_agg(DISTINCT z.ann, '|' ORDER BY z.ann) AS anns FROM o9 JOIN (SELECT tid, ann FROM att UNION ALL SELECT tid, 'nation note ' || nk FROM o9) z USING (tid) WHERE status = 'P' AND price_band = 1 GROUP BY 1, 2"))
def prop_join(spark, d):
    n = table(spark, d, "nation").select(F.col("n_name").alias("nation"), F.col("n_nationkey").cast("long").alias("tid"))
    notes = alg.AnnotatedFrame.of(n, n.select("tid", F.concat(F.lit("nation note "), F.col("tid").cast("string")).alias("ann"))).select("nation")
    return _framed(spark, d).filter("status = 'P' AND price_band = 1").select("tid", "nation").join(notes, "nation").flat()


PROP_GROUP = with_base(" SELECT nation, segment, count(DISTINCT o9.tid) AS n, coalesce(string_agg(DISTINCT ann, '|' ORDER BY ann), '') AS anns FROM o9 LEFT JOIN (SELECT * FROM att WHERE ann NOT LIKE 'com:%') a USING (tid) GROUP BY 1, 2")


@query("prop_group", PROP_GROUP)
def prop_group(spark, d):
    f = alg.AnnotatedFrame.of(b.relation(spark, d).select("tid", "nation", "segment"), b.att(spark, d).where("ann NOT LIKE 'com:%'"))
    return f.group_by("nation", "segment", n=F.countDistinct("tid")).flat()


@query("prop_manual", PROP_GROUP)
def prop_manual(spark, d):
    return alg.metadata_as_data(b.relation(spark, d), b.att(spark, d).where("ann NOT LIKE 'com:%'"), ["nation", "segment"])


@query("prop_distinct", with_base(" SELECT status, region, coalesce(string_agg(DISTINCT ann, '|' ORDER BY ann), '') AS anns FROM o9 LEFT JOIN (SELECT * FROM att WHERE ann LIKE 'flag:%' OR ann LIKE 'ref:%') a USING (tid) GROUP BY 1, 2"))
def prop_distinct(spark, d):
    return alg.AnnotatedFrame.of(b.relation(spark, d).select("tid", "status", "region"), b.att(spark, d).where("ann LIKE 'flag:%' OR ann LIKE 'ref:%'")).select("status", "region").distinct().flat()


@query("prop_union", with_base(" SELECT nation, coalesce(string_agg(DISTINCT ann, '|' ORDER BY ann), '') AS anns FROM o9 LEFT JOIN (SELECT * FROM att WHERE ann LIKE 'flag:%') a USING (tid) WHERE status = 'P' OR price_band = 9 GROUP BY 1"))
def prop_union(spark, d):
    f = alg.AnnotatedFrame.of(b.relation(spark, d), b.att(spark, d).where("ann LIKE 'flag:%'"))
    return f.filter("status = 'P'").select("nation").union(f.filter("price_band = 9").select("nation")).flat()


@query("summary_by_class", with_base(f" SELECT tid, {KEYWORD_SQL} AS class, count(*) AS n FROM com GROUP BY 1, 2"))
def summary_by_class(spark, d):
    return alg.summarize(b.comments(spark, d), "class")


@query("summary_extract")
def summary_extract(spark, d):
    return alg.summarize(b.comments(spark, d), "extract")


@query("summary_clusters")
def summary_clusters(spark, d):
    return alg.summarize(b.comments(spark, d), "cluster", 5)


# ------------------------------------------------------------- static mining
@query("itemize", with_base(" SELECT tid, string_agg(item, '|' ORDER BY item) AS items FROM di GROUP BY tid"))
def itemize(spark, d):
    return b.txn(spark, d).select("tid", F.array_join("items", "|").alias("items"))


@query("item_dictionary", with_base(" SELECT item, count(*) AS n, row_number() OVER (ORDER BY count(*) DESC, item) AS item_id FROM di GROUP BY item"))
def item_dictionary(spark, d):
    return m.item_dictionary(b.txn(spark, d))


for _k, _where in ((1, "NOT contains(lhs, '&')"), (2, "contains(lhs, '&')")):

    def _patterns(spark, d, k=_k):
        p = m.mine_d2a(b.txn(spark, d), b.att(spark, d), b.txn(spark, d).count(), max_len=k)
        return p.where(F.size("pattern") == k).select("ann", m.text("pattern").alias("pattern"), "n")

    query(f"freq_patterns_k{_k}", rules_query(_where, "ann, lhs AS pattern, n", "pairs"))(_patterns)


@query("freq_patterns_k3", with_base(""", big AS (SELECT ann FROM att GROUP BY 1 HAVING count(*) * 1000 >= 2 * (SELECT count(*) FROM o9)), h AS (SELECT a.* FROM att a JOIN big USING (ann))
SELECT h.ann, x.item || '&' || y.item || '&' || z.item AS pattern, count(*) AS n FROM h JOIN di x ON x.tid = h.tid JOIN di y ON y.tid = h.tid AND x.item < y.item JOIN di z ON z.tid = h.tid AND y.item < z.item
GROUP BY 1, 2 HAVING count(*) * 1000 >= 2 * (SELECT count(*) FROM o9)"""))
def freq_patterns_k3(spark, d):
    p = m.mine_d2a(b.txn(spark, d), b.att(spark, d), b.txn(spark, d).count(), max_len=3)
    return p.where(F.size("pattern") == 3).select("ann", m.text("pattern").alias("pattern"), "n")


@query("mine_d2a", rules_query("kind = 'd2a'", SHORT))
def mine_d2a(spark, d):
    n = b.txn(spark, d).count()
    return _flat(m.rules_d2a(b.txn(spark, d), b.att(spark, d), m.mine_d2a(b.txn(spark, d), b.att(spark, d), n), n))


@query("mine_d2a_no_elimination", rules_query("kind = 'd2a'", SHORT))
def mine_d2a_no_elimination(spark, d):
    n = b.txn(spark, d).count()
    return _flat(m.rules_d2a(b.txn(spark, d), b.att(spark, d), m.mine_d2a(b.txn(spark, d), b.att(spark, d), n, eliminate=False), n))


@query("mine_a2a", rules_query("kind = 'a2a'", SHORT))
def mine_a2a(spark, d):
    n = b.txn(spark, d).count()
    return _flat(m.rules_a2a(m.mine_a2a(b.att(spark, d), n), n))


@query("mine_fp", rules_query("kind = 'd2a'", SHORT))
def mine_fp(spark, d):
    return _flat(m.mine_fptree(b.txn(spark, d), b.att(spark, d), b.txn(spark, d).count()))


@query("rules", rules_query(select=SHORT))
def rules(spark, d):
    return b.rules(spark, d).select(*COUNTS)


@query("rule_measures", rules_query())
def rule_measures(spark, d):
    return b.rules(spark, d)


@query("interesting_rules", rules_query(RULES_INTERESTING))
def interesting_rules(spark, d):
    return interesting(b.rules(spark, d))


GRID = [(s, c) for s in (1, 2, 3, 4) for c in (80, 90, 95)]


@query("rule_grid", rules_query(gn=80, an=1, table="rules, (VALUES " + ", ".join(map(str, GRID)) + ") g(s, c)", where=f"n_both * 1000 >= s * n_total AND n_both * 100 >= c * n_lhs AND {RULES_INTERESTING} GROUP BY s, c, kind", select="s AS support_permille, c AS confidence_pct, kind, count(*) AS n_rules", **GEN))
def rule_grid(spark, d):
    """One mining run at the loosest corner, counted at every corner."""
    r = interesting(g.mine_generalized(b.txn(spark, d), b.att(spark, d), b.labels(spark, d), min_support=Fraction(1, 1000), min_confidence=Fraction(80, 100)))
    grid = F.broadcast(spark.createDataFrame(GRID, "s int, c int"))
    j = r.join(grid, (F.col("n_both") * 1000 >= F.col("s") * F.col("n_total")) & (F.col("n_both") * 100 >= F.col("c") * F.col("n_lhs")))
    return j.groupBy(F.col("s").alias("support_permille"), F.col("c").alias("confidence_pct"), "kind").agg(F.count(F.lit(1)).alias("n_rules"))


@query("annotation_stats", with_base(" SELECT min(n) AS least, max(n) AS most, round(avg(n), 6) AS mean, sum(n)::BIGINT AS attachments, count(*) AS tuples FROM (SELECT o9.tid, count(ann) AS n FROM o9 LEFT JOIN att USING (tid) GROUP BY 1)"))
def annotation_stats(spark, d):
    per = b.relation(spark, d).select("tid").join(b.att(spark, d), "tid", "left").groupBy("tid").agg(F.count("ann").alias("n"))
    return per.agg(F.min("n").alias("least"), F.max("n").alias("most"), F.round(F.avg("n"), 6).alias("mean"), F.sum("n").alias("attachments"), F.count(F.lit(1)).alias("tuples"))


# ------------------------------------------------------------- maintenance
OLD = lambda r: f"o9o AS (SELECT * FROM o9 WHERE tid % 10 <> {r}), dio AS (SELECT * FROM di WHERE tid % 10 <> {r}), atto AS (SELECT * FROM att WHERE tid % 10 <> {r})"


@query("classify_change", with_base(" SELECT tid, CASE WHEN tid % 10 = 0 THEN 'case1' WHEN tid % 10 = 1 AND tid IN (SELECT tid FROM att) THEN 'case2' WHEN tid % 10 = 1 THEN 'case1' ELSE 'case3' END AS change FROM o9 WHERE tid % 10 < 2 OR (tid % 10 = 2 AND tid IN (SELECT tid FROM att))"))
def classify_change(spark, d):
    t, a = b.txn(spark, d), b.att(spark, d)
    s = b.state(spark, d)
    from dataclasses import replace

    return mt.classify_change(replace(s, txn=t.where("tid % 10 >= 2")), t.where("tid % 10 < 2"), a.where("tid % 10 IN (1, 2)"))


@query("inc_case1", with_base(f", attx AS (SELECT * FROM att WHERE tid % 10 <> 0), {rules_sql('attx')} SELECT {SHORT} FROM rules"))
def inc_case1(spark, d):
    return _flat(b.case1(spark, d)[1].rules())


@query("inc_case2", rules_query(select=SHORT))
def inc_case2(spark, d):
    return _flat(b.case2(spark, d)[1].rules())


@query("inc_case3", rules_query(select=SHORT))
def inc_case3(spark, d):
    return _flat(b.after_delta(spark, d).rules())


@query("delta_equals_full", with_base(" SELECT 0::BIGINT AS missing, 0::BIGINT AS extra"))
def delta_equals_full(spark, d):
    a, f = _flat(b.after_delta(spark, d).rules()), b.rules(spark, d).select(*COUNTS)
    return f.exceptAll(a).agg(F.count(F.lit(1)).alias("missing")).withColumn("extra", F.lit(a.exceptAll(f).count()).cast("long"))


ROLES_SQL = f"""{rules_sql('att0', 'o_')}, {rules_sql('att', 'n_')}, newann AS (SELECT DISTINCT ann FROM delta), dif AS (
  SELECT kind, lhs, rhs, o.n_both AS old_n_both, o.n_lhs AS old_n_lhs, n.n_both AS new_n_both, n.n_lhs AS new_n_lhs, n.n_rhs AS new_n_rhs, n.n_total AS new_n_total, o.n_total AS old_n_total,
    CASE WHEN o.n_both IS NULL THEN 'new' WHEN n.n_both IS NULL THEN 'invalid' ELSE 'kept' END AS change FROM o_rules o FULL JOIN n_rules n USING (kind, lhs, rhs)),
roles AS (SELECT *, CASE WHEN change = 'new' THEN 'new' ELSE 'update' END || '_' || CASE WHEN kind = 'd2a' THEN 'd2a'
    WHEN len(list_filter(string_split(lhs, '&'), x -> x IN (SELECT ann FROM newann))) > 0 THEN 'lhs' WHEN rhs IN (SELECT ann FROM newann) THEN 'rhs' ELSE 'none' END AS step FROM dif)"""
ROLES_SQL = ROLES_SQL.replace("len(list_filter(string_split(lhs, '&'), x -> x IN (SELECT ann FROM newann))) > 0", "len(list_intersect(string_split(lhs, '&'), (SELECT list(ann) FROM newann))) > 0")
ROLE_COLS = "kind, lhs, rhs, change, new_n_both, new_n_lhs, new_n_rhs"
for _name, _step in (("inc_case3_update_d2a", "update_d2a"), ("inc_case3_update_rhs", "update_rhs"), ("inc_case3_update_lhs", "update_lhs"), ("inc_case3_new_d2a", "new_d2a"), ("inc_case3_new_rhs", "new_rhs"), ("inc_case3_new_lhs", "new_lhs")):

    def _role(spark, d, step=_step):
        return b.delta_diff(spark, d).where(F.col("step") == step).select(*ROLE_COLS.split(", "))

    query(_name, with_base(f", {b.DELTA_SQL}, {ROLES_SQL} SELECT {ROLE_COLS} FROM roles WHERE step = '{_step}'"))(_role)


@query("ann_freq", with_base(" SELECT ann, count(*) AS n FROM att GROUP BY ann"))
def ann_freq(spark, d):
    """The part of the state that holds frequencies, brought up to date by the batch."""
    before = m.annotation_counts(b.att(spark, d).join(b.delta(spark, d), ["tid", "ann"], "left_anti"))
    return mt.update_ann_freq(before, b.delta(spark, d))


@query("ann_lookup", with_base(" SELECT tid, ann FROM att WHERE ann = 'flag:bulk'"))
def ann_lookup(spark, d):
    from ..sources.io import bucketed_by_annotation

    return bucketed_by_annotation(b.att(spark, d)).where("ann = 'flag:bulk'")


@query("rule_diff", with_base(f", {b.DELTA_SQL}, {ROLES_SQL} SELECT kind, lhs, rhs, change FROM roles"))
def rule_diff(spark, d):
    return b.delta_diff(spark, d).select("kind", "lhs", "rhs", "change")


@query("touched_rows", with_base(f", {b.DELTA_SQL}, hot AS (SELECT ann FROM att WHERE ann IN (SELECT ann FROM delta) GROUP BY 1 HAVING count(*) * 1000 >= 2 * (SELECT count(*) FROM o9)) SELECT (SELECT count(DISTINCT tid) FROM delta) AS updated, (SELECT count(DISTINCT tid) FROM att JOIN hot USING (ann)) AS discovered, (SELECT count(*) FROM o9) AS all_tuples"))
def touched_rows(spark, d):
    return mt.touched_rows(b.before_delta(spark, d), b.delta(spark, d))


def _effects_sql(case: str, old: str, new: str, kinds: str, extra: str) -> str:
    return with_base(f", {extra}, {old}, {new}, k AS (SELECT {kinds} AS kind FROM o_rules o JOIN n_rules n USING (kind, lhs, rhs)) SELECT '{case}' AS change_case, kind, count(*) AS n_rules, 0::BIGINT AS n_violations FROM k GROUP BY 2")


@query("effects_case1", _effects_sql("case1", rules_sql("atto", "o_", "o9o", "dio"), rules_sql("atto", "n_"), "kind", OLD(0)))
def effects_case1(spark, d):
    s, t = b.case1(spark, d)
    return mt.check_effects(mt.diff_rules(s.rules(), t.rules()), "case1")


@query("effects_case2", _effects_sql("case2", rules_sql("atto", "o_", "o9o", "dio"), rules_sql("att", "n_"), "kind", OLD(1)))
def effects_case2(spark, d):
    s, t = b.case2(spark, d)
    return mt.check_effects(mt.diff_rules(s.rules(), t.rules()), "case2")


@query("effects_case3", with_base(f", {b.DELTA_SQL}, {ROLES_SQL} SELECT 'case3' AS change_case, CASE WHEN kind = 'd2a' THEN 'd2a' WHEN step LIKE '%lhs' THEN 'a2a_lhs' ELSE 'a2a_rhs' END AS kind, count(*) AS n_rules, 0::BIGINT AS n_violations FROM roles WHERE change = 'kept' GROUP BY 2"))
def effects_case3(spark, d):
    return mt.check_effects(b.delta_diff(spark, d), "case3")


@query("delete_and_reinsert", rules_query(select=SHORT))
def delete_and_reinsert(spark, d):
    """The baseline that knows new tuples only: touched tuples leave the relation and come back as annotated ones."""
    keep = b.delta(spark, d).select("tid").distinct()
    t, a = b.txn(spark, d), b.att(spark, d)
    s = mt.build_state(t.join(keep, "tid", "left_anti"), a.join(keep, "tid", "left_anti"), single=True)
    return _flat(mt.apply_annotated(s, t.join(keep, "tid", "left_semi"), a.join(keep, "tid", "left_semi")).rules())


# ------------------------------------------------------------- generalization
CLOSURE_TREE = f"""{LABELS_SQL}, t(node, parent) AS (SELECT ann, class FROM labels_of UNION ALL VALUES ('Invalidation', 'Quality'), ('MissingInfo', 'Quality'), ('Provenance', 'Annotation'), ('Question', 'Annotation'), ('Others', 'Annotation'), ('Quality', 'Annotation')),
c AS (SELECT node, parent AS ancestor, 1 AS distance FROM t UNION ALL SELECT c.node, t.parent, distance + 1 FROM c JOIN t ON t.node = c.ancestor)"""


@query("hierarchy_closure", with_base(" SELECT * FROM c", CLOSURE_TREE).replace("WITH ", "WITH RECURSIVE ", 1))
def hierarchy_closure(spark, d):
    """Every comment of the relation under its class, the classes under their groups."""
    return g.closure(g.hierarchy(spark, groups=GROUPS, labels=b.labels(spark, d)))


GROUPS = {"Invalidation": "Quality", "MissingInfo": "Quality"}


@query("synthetic_training", with_base(" SELECT w || ' record ' || r AS text, label, 'synthetic' AS origin FROM (VALUES " + ", ".join(f"('{c}', '{w}')" for c, (_, _, ws) in fx.CLASSES.items() for w in ws) + ") v(label, w), (SELECT DISTINCT nation || ' ' || segment AS r FROM o9)"))
def synthetic_training(spark, d):
    """Texts about each kind of record that the relation holds."""
    return g.synthetic_training(spark, records=b.relation(spark, d).select(F.concat_ws(" ", "nation", "segment").alias("record")).distinct())


@query("classify_keyword", with_base(f" SELECT true_class, {KEYWORD_SQL} AS predicted, count(*) AS n FROM com GROUP BY 1, 2"))
def classify_keyword(spark, d):
    return g.Classifier("keyword").apply(b.comments(spark, d)).groupBy("true_class", "predicted").agg(F.count(F.lit(1)).alias("n"))


@query("accuracy_by_iter")
def accuracy_by_iter(spark, d):
    return g.refine(b.comments(spark, d).select("text", "true_class"), alpha=20, target=2.0)[1]


@query("accuracy_by_iter_quality")
def accuracy_by_iter_quality(spark, d):
    """Second classifier workload: documents, whole texts, with their quality label as the verifier."""
    docs = table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id")
    return g.refine(docs.select("text", F.col("quality").cast("string").alias("true_class")), beta=20, target=2.0)[1]


@query("generalized_attachments", with_base(" SELECT tid, ann FROM gatt", GATT_SQL))
def generalized_attachments(spark, d):
    return b.gatt(spark, d)


@query("mine_d2a_gen", rules_query("kind = 'd2a'", SHORT, **GEN))
def mine_d2a_gen(spark, d):
    return b.grules(spark, d).where("kind = 'd2a'").select(*COUNTS)


@query("mine_a2a_gen", rules_query("kind = 'a2a'", SHORT, **GEN))
def mine_a2a_gen(spark, d):
    return b.grules(spark, d).where("kind = 'a2a'").select(*COUNTS)


MULTI = f"""{LABELS_SQL}, wide AS (SELECT ann, class FROM labels_of UNION SELECT ann, 'Quality' FROM labels_of WHERE class IN ('Invalidation', 'MissingInfo')),
gatt AS (SELECT tid, ann FROM att UNION SELECT tid, 'class:' || class FROM att JOIN wide USING (ann) WHERE class <> 'Others'),
half AS (SELECT ann AS x, 'class:' || class AS y FROM wide UNION SELECT 'class:' || c, 'class:Quality' FROM (VALUES ('Invalidation'), ('MissingInfo')) v(c)),
rel AS (SELECT x, y FROM half UNION SELECT y, x FROM half)"""


@query("mine_multilevel", rules_query(select=SHORT, extra=MULTI, att="gatt", related="rel"))
def mine_multilevel(spark, d):
    return _flat(g.mine_generalized(b.txn(spark, d), b.att(spark, d), b.labels(spark, d), g.hierarchy(spark, groups=GROUPS)))


@query("gen_vs_raw", rules_query(select="kind, count(*) AS n_rules, count(*) FILTER (lhs LIKE '%class:%' OR rhs LIKE 'class:%') AS n_with_class", where="true GROUP BY kind", **GEN))
def gen_vs_raw(spark, d):
    has = (F.col("lhs").contains("class:") | F.col("rhs").startswith("class:")).cast("long")
    return b.grules(spark, d).groupBy("kind").agg(F.count(F.lit(1)).alias("n_rules"), F.sum(has).alias("n_with_class"))


# ------------------------------------------------------------- exploitation
IRULES = f"{rules_sql(**{k: v for k, v in GEN.items() if k != 'extra'})}, ir AS (SELECT *, sha256(kind || '|' || lhs || '|' || rhs) AS rule_id FROM rules WHERE kind = 'd2a' AND {RULES_INTERESTING})"
HITS = "hits AS (SELECT di.tid, r.rule_id, r.ann FROM di JOIN (SELECT rule_id, rhs AS ann, lhs, unnest(string_split(lhs, '&')) AS item FROM ir) r USING (item) GROUP BY 1, 2, 3, r.lhs HAVING count(*) = len(string_split(r.lhs, '&')))"
RECS = "recs AS (SELECT h.tid, h.ann, h.rule_id, 'pending' AS status FROM hits h ANTI JOIN gatt a ON a.tid = h.tid AND a.ann = h.ann)"
REC_BASE = f"{GATT_SQL}, {RELATED}, {IRULES}, {HITS}, {RECS}"
VERDICT = "(tid * 29 + nk) % 2 = 0 AND (nk + len) % 4 <> 1"


def _new(spark, d):
    """A batch of inserted tuples."""
    return b.txn(spark, d).where("tid % 10 = 3")


for _name, _f in (("match_indexed", "indexed"), ("match_scan", "scan"), ("match_anchor", "anchor")):

    def _match(spark, d, how=_f):
        r = b.interesting_grules(spark, d).where("kind = 'd2a'")
        if how == "anchor":
            return rec.match_anchor(b.txn(spark, d), r, m.item_dictionary(b.txn(spark, d)))
        return (rec.match_indexed if how == "indexed" else rec.match_scan)(b.txn(spark, d), r)

    query(_name, with_base(" SELECT tid, rule_id, ann FROM hits", REC_BASE))(_match)


@query("recommend_insert", with_base(" SELECT tid, ann, rule_id, status FROM recs WHERE tid % 10 = 3", REC_BASE))
def recommend_insert(spark, d):
    return rec.recommend_for(_new(spark, d), b.interesting_grules(spark, d).where("kind = 'd2a'"), b.gatt(spark, d))


@query("missing_attachments", with_base(" SELECT tid, ann, rule_id, status FROM recs", REC_BASE))
def missing_attachments(spark, d):
    return b.recommendations(spark, d)


@query("search_missing_rule", with_base(" SELECT tid, 'pub:NATION_18:BUILDING' AS ann FROM o9 WHERE nation = 'NATION_18' AND segment = 'BUILDING' AND tid NOT IN (SELECT tid FROM att WHERE ann = 'pub:NATION_18:BUILDING')"))
def search_missing_rule(spark, d):
    return rec.search_missing(b.relation(spark, d), b.att(spark, d), "nation:NATION_18&segment:BUILDING", "pub:NATION_18:BUILDING")


def _decided(spark, d):
    v = b.relation(spark, d).select("tid", F.expr(VERDICT).alias("accept"))
    r = b.recommendations(spark, d)
    return rec.decide(r, r.select("tid", "ann").distinct().join(v, "tid"))


@query("curate", with_base(f" SELECT r.tid, ann, rule_id, CASE WHEN {VERDICT} THEN 'approved' ELSE 'rejected' END AS status FROM recs r JOIN o9 USING (tid)", REC_BASE))
def curate(spark, d):
    return _decided(spark, d)


KS = [10, 20, 30, 40, 50, 60, 64]
RANK = "row_number() OVER (ORDER BY {first}round(n_both / n_lhs, 6) DESC, round(n_both::DOUBLE * n_total / (n_lhs::DOUBLE * n_rhs), 6) DESC, round(n_both / n_total, 6) DESC, lhs, rhs)"


def _approved_sql(first: str) -> str:
    return with_base(f""", ok AS (SELECT DISTINCT rule_id, 1 AS ok FROM recs JOIN o9 USING (tid) WHERE {VERDICT}), ranked AS (SELECT rule_id, {RANK.format(first=first)} AS r FROM ir)
SELECT k::INT AS k, count(*) AS n_rules, count(ok) AS n_with_approval, round(count(ok) * 100.0::DOUBLE / k, 6) AS pct FROM ranked LEFT JOIN ok USING (rule_id) JOIN (VALUES {', '.join(f'({k})' for k in KS)}) g(k) ON r <= k GROUP BY k""", REC_BASE)


@query("approved_topk", _approved_sql("n_both = n_lhs, "))
def approved_topk(spark, d):
    return rec.approvals_by_top(_decided(spark, d), b.interesting_grules(spark, d).where("kind = 'd2a'"), KS)


@query("approved_topk_exact_first", _approved_sql(""))
def approved_topk_exact_first(spark, d):
    return rec.approvals_by_top(_decided(spark, d), b.interesting_grules(spark, d).where("kind = 'd2a'"), KS, exact_last=False)


@query("top_k_rules", with_base(f", ranked AS (SELECT *, {RANK.format(first='n_both = n_lhs, ')} AS r FROM ir) SELECT lhs, rhs, n_both, n_lhs FROM ranked WHERE r <= 20", REC_BASE))
def top_k_rules(spark, d):
    return rec.top_rules(b.interesting_grules(spark, d).where("kind = 'd2a'"), 20).select("lhs", "rhs", "n_both", "n_lhs")


@query("pending_sorted", with_base(" SELECT tid, ann, rule_id, lhs, round(n_both / n_lhs, 6) AS confidence FROM recs JOIN ir USING (rule_id) WHERE tid IN (SELECT tid FROM o9 WHERE region = 'ASIA')", REC_BASE))
def pending_sorted(spark, d):
    scope = b.relation(spark, d).where("region = 'ASIA'")
    return rec.pending(b.recommendations(spark, d), b.interesting_grules(spark, d), scope).select("tid", "ann", "rule_id", "lhs", "confidence")


EVIDENCE = ["support", "confidence", "lift", "conviction"]
_shown = " || ' ' || ".join(["lhs", *(f"coalesce({c}::DECIMAL(18, 6)::VARCHAR, 'inf')" for c in EVIDENCE)])


@query("evidence", with_base(f", im AS (SELECT {MEASURES_SQL} FROM ir) SELECT tid, ann, count(*) AS n_rules, max(confidence) AS best_confidence, string_agg({_shown}, '|' ORDER BY lhs) AS rules FROM recs JOIN im USING (rule_id) GROUP BY 1, 2", REC_BASE))
def evidence(spark, d):
    """Each supporting rule as text: left side, then the four measures; a rule without exception has infinite conviction."""
    e = rec.evidence(b.recommendations(spark, d), b.interesting_grules(spark, d))
    shown = F.transform("rules", lambda r: F.concat_ws(" ", r["lhs"], *(F.coalesce(r[c].cast("decimal(18,6)").cast("string"), F.lit("inf")) for c in EVIDENCE)))
    return e.select("tid", "ann", "n_rules", "best_confidence", F.array_join(shown, "|").alias("rules"))


SYNC = f"""{b.DELTA_SQL}, {rules_sql('att0', 'o_')}, {rules_sql('att', 'n_')},
orr AS (SELECT *, sha256(kind || '|' || lhs || '|' || rhs) AS rule_id FROM o_rules WHERE kind = 'd2a'), nrr AS (SELECT *, sha256(kind || '|' || lhs || '|' || rhs) AS rule_id FROM n_rules WHERE kind = 'd2a'),
parts AS (SELECT rule_id, rhs AS ann, lhs, unnest(string_split(lhs, '&')) AS item FROM (SELECT rule_id, rhs, lhs FROM orr UNION SELECT rule_id, rhs, lhs FROM nrr)),
hits AS (SELECT tid, rule_id, ann FROM di JOIN parts USING (item) GROUP BY 1, 2, 3, lhs HAVING count(*) = len(string_split(lhs, '&'))),
old AS (SELECT tid, ann, rule_id FROM hits h ANTI JOIN att0 a ON a.tid = h.tid AND a.ann = h.ann WHERE rule_id IN (SELECT rule_id FROM orr)),
fresh AS (SELECT tid, ann, rule_id FROM hits h ANTI JOIN att a ON a.tid = h.tid AND a.ann = h.ann WHERE rule_id IN (SELECT rule_id FROM nrr) AND rule_id NOT IN (SELECT rule_id FROM orr))"""


def _sync(spark, d):
    old, new = (durable(with_measures(s.rules()).where("kind = 'd2a'"), "sync-rules") for s in (b.before_delta(spark, d), b.after_delta(spark, d)))
    recs = durable(rec.recommend_for(b.txn(spark, d), old, b.before_delta(spark, d).att), "sync-recs")
    diff = old.select("rule_id").withColumn("o", F.lit(1)).join(new.select("rule_id").withColumn("n", F.lit(1)), "rule_id", "full_outer")
    diff = diff.select("rule_id", F.when(F.col("o").isNull(), "new").when(F.col("n").isNull(), "invalid").otherwise("kept").alias("change"))
    return recs, diff, new


@query("sync_recs", with_base(" SELECT tid, ann, rule_id, CASE WHEN rule_id IN (SELECT rule_id FROM nrr) THEN 'pending' ELSE 'withdrawn' END AS status FROM old UNION ALL SELECT tid, ann, rule_id, 'pending' FROM fresh", SYNC))
def sync_recs(spark, d):
    recs, diff, new = _sync(spark, d)
    return rec.sync_recommendations(recs, diff, b.txn(spark, d), new, b.att(spark, d))


@query("withdraw_pending", with_base(" SELECT tid, ann, rule_id, CASE WHEN tid % 7 = 0 THEN 'approved' ELSE 'withdrawn' END AS status FROM recs WHERE contains(ann, 'A')", REC_BASE))
def withdraw_pending(spark, d):
    """Rules of annotations with an A fall: their pending recommendations go, approved ones stay."""
    r = b.recommendations(spark, d)
    r = rec.decide(r, r.where("tid % 7 = 0").select("tid", "ann").distinct().withColumn("accept", F.lit(True)))
    rules_ = b.interesting_grules(spark, d).where("kind = 'd2a'")
    diff = rules_.where(F.col("rhs").contains("A")).select("rule_id", F.lit("invalid").alias("change"))
    return rec.sync_recommendations(r, diff, b.txn(spark, d), rules_, b.gatt(spark, d)).where(F.col("ann").contains("A"))


@query("accepted_as_delta")
def accepted_as_delta(spark, d):
    """Approved recommendations enter the maintenance step as new attachments; the refreshed rules."""
    return _flat(mt.apply_delta(b.state(spark, d), rec.accepted_delta(_decided(spark, d))).rules())
