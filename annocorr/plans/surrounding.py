"""Queries for the operators around the methods: sources, joins, aggregates, windows, sets, scalars, streams, UDFs."""
from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import mining as m
from ..operators.recommend import match_scan
from ..sources import io
from ..sources.io import table
from ..streaming import stream as st
from . import base as b
from .base import query
from .methods import REC_BASE, ROLES_SQL, SHORT, _new
from .sql import GATT_SQL, KEYWORD_SQL, rules_query, rules_sql, with_base

TABLES = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id",
          "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id"}


@query("scan_parquet_stats", " UNION ALL ".join(f"SELECT '{t}' AS tbl, count(*) AS n_rows, count(DISTINCT {k}) AS n_keys FROM {t}" for t, k in TABLES.items()))
def scan_parquet_stats(spark, d):
    out = None
    for t, k in TABLES.items():
        one = table(spark, d, t).agg(F.count(F.lit(1)).alias("n_rows"), F.countDistinct(k).alias("n_keys")).select(F.lit(t).alias("tbl"), "n_rows", "n_keys")
        out = one if out is None else out.unionByName(one)
    return out


@query("csv_roundtrip", rules_query())
def csv_roundtrip(spark, d):
    return io.roundtrip(b.rules(spark, d), "csv", header="true", escape='"')


@query("json_roundtrip", rules_query())
def json_roundtrip(spark, d):
    return io.roundtrip(b.rules(spark, d), "json")


@query("bucketed_ann_lookup", with_base(" SELECT count(*) AS n, min(tid) AS lo, max(tid) AS hi FROM att WHERE ann = 'flag:many'"))
def bucketed_ann_lookup(spark, d):
    return io.bucketed_by_annotation(b.att(spark, d)).where("ann = 'flag:many'").agg(F.count(F.lit(1)).alias("n"), F.min("tid").alias("lo"), F.max("tid").alias("hi"))


@query("partitioned_write_prune", with_base(" SELECT tid, ann, rule_id FROM recs WHERE tid % 4 = 2", REC_BASE))
def partitioned_write_prune(spark, d):
    recs = b.recommendations(spark, d).withColumn("batch_id", (F.col("tid") % 4).cast("int"))
    return io.partitioned(recs, "batch_id", "recommended").where("batch_id = 2").select("tid", "ann", "rule_id")


@query("filter_conjunctive", with_base(" SELECT tid, nation, price_band FROM o9 WHERE status = 'F' AND segment = 'BUILDING'"))
def filter_conjunctive(spark, d):
    return b.relation(spark, d).where("status = 'F' AND segment = 'BUILDING'").select("tid", "nation", "price_band")


@query("filter_in_range_like", "SELECT o_orderkey AS tid, o_orderpriority AS priority FROM orders WHERE o_orderpriority LIKE '%-%' AND o_orderstatus IN ('F', 'P') AND o_totalprice BETWEEN 100000 AND 200000")
def filter_in_range_like(spark, d):
    o = table(spark, d, "orders").where(F.col("o_orderpriority").like("%-%") & F.col("o_orderstatus").isin("F", "P") & F.col("o_totalprice").between(100000, 200000))
    return o.select(F.col("o_orderkey").alias("tid"), F.col("o_orderpriority").alias("priority"))


@query("filter_null_safe", "SELECT count(*) FILTER (o_orderstatus IS NOT DISTINCT FROM NULL) AS n_null, count(*) FILTER (o_orderstatus IS NOT DISTINCT FROM 'F') AS n_f FROM orders")
def filter_null_safe(spark, d):
    s = F.col("o_orderstatus")
    return table(spark, d, "orders").agg(F.count_if(s.eqNullSafe(F.lit(None))).alias("n_null"), F.count_if(s.eqNullSafe("F")).alias("n_f"))


@query("project_bands", with_base(" SELECT tid, yr, mo, price_band, acct_band FROM o9"))
def project_bands(spark, d):
    return b.relation(spark, d).select("tid", "yr", "mo", "price_band", "acct_band")


# ------------------------------------------------------------- joins
JOINED = with_base(" SELECT region, count(*) AS n, count(DISTINCT ann) AS anns FROM att JOIN o9 USING (tid) GROUP BY 1")
for _name, _hint in (("join_broadcast", "broadcast"), ("join_sortmerge", "merge"), ("join_shuffle_hash", "shuffle_hash")):

    def _joined(spark, d, hint=_hint):
        j = b.att(spark, d).join(b.relation(spark, d).select("tid", "region").hint(hint), "tid")
        return j.groupBy("region").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("ann").alias("anns"))

    query(_name, JOINED)(_joined)


@query("join_semi_tuples_with", with_base(" SELECT tid, nation FROM o9 WHERE tid IN (SELECT tid FROM att WHERE ann = 'flag:many')"))
def join_semi_tuples_with(spark, d):
    return b.relation(spark, d).join(b.att(spark, d).where("ann = 'flag:many'"), "tid", "left_semi").select("tid", "nation")


@query("join_anti_missing_rhs", with_base(" SELECT tid, nation, segment FROM o9 WHERE NOT EXISTS (SELECT 1 FROM att a WHERE a.tid = o9.tid AND a.ann = 'pub:' || nation || ':' || segment)"))
def join_anti_missing_rhs(spark, d):
    r = b.relation(spark, d).withColumn("ann", F.concat(F.lit("pub:"), "nation", F.lit(":"), "segment"))
    return r.join(b.att(spark, d), ["tid", "ann"], "left_anti").select("tid", "nation", "segment")


@query("join_left_annotation_counts", with_base(" SELECT o9.tid, count(ann) AS n FROM o9 LEFT JOIN att USING (tid) GROUP BY 1"))
def join_left_annotation_counts(spark, d):
    return b.relation(spark, d).select("tid").join(b.att(spark, d), "tid", "left").groupBy("tid").agg(F.count("ann").alias("n"))


@query("join_full_rule_diff", with_base(f", {b.DELTA_SQL}, {ROLES_SQL} SELECT kind, change, count(*) AS n FROM roles GROUP BY 1, 2"))
def join_full_rule_diff(spark, d):
    return b.delta_diff(spark, d).groupBy("kind", "change").agg(F.count(F.lit(1)).alias("n"))


@query("join_theta_scan_match", with_base(" SELECT rule_id, count(*) AS n FROM hits GROUP BY 1", REC_BASE))
def join_theta_scan_match(spark, d):
    return match_scan(b.txn(spark, d), b.interesting_grules(spark, d).where("kind = 'd2a'")).groupBy("rule_id").agg(F.count(F.lit(1)).alias("n"))


BANDS = [("low", 0, 50_000), ("middle", 50_000, 200_000), ("high", 200_000, 10_000_000)]


@query("join_range_bands", "SELECT band, count(*) AS n FROM orders JOIN (VALUES " + ", ".join(map(str, BANDS)) + ") v(band, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY 1")
def join_range_bands(spark, d):
    v = F.broadcast(spark.createDataFrame(BANDS, "band string, lo long, hi long"))
    return table(spark, d, "orders").join(v, (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


def _events(spark, d) -> DataFrame:
    return table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("join_asof_annotation", "SELECT p.event_id, e.event_id AS error_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') e ON p.user_id = e.user_id AND p.ts > e.ts")
def join_asof_annotation(spark, d):
    """Latest earlier error of the same user for each purchase: one sort, no pair is built."""
    e = _events(spark, d).where("event_type IN ('purchase', 'error')")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    e = e.withColumn("ts", F.unix_micros("ts"))
    last = F.max(F.when(F.col("event_type") == "error", F.struct("ts", "event_id"))).over(w)
    return e.withColumn("x", last).where("event_type = 'purchase'").select("event_id", F.col("x.event_id").alias("error_id"))


@query("join_interval_events", "SELECT s.user_id, count(*) AS n FROM events s JOIN events p ON s.user_id = p.user_id AND p.ts > s.ts AND p.ts <= s.ts + INTERVAL 24 HOUR WHERE s.event_type = 'signup' AND p.event_type = 'purchase' GROUP BY 1")
def join_interval_events(spark, d):
    """Equi-join on user and day bucket (each signup in two buckets), then the exact interval."""
    e = _events(spark, d)
    day = F.floor(F.unix_seconds("ts") / 86400)
    s = e.where("event_type = 'signup'").select("user_id", F.col("ts").alias("s_ts"), F.explode(F.array(day, day + 1)).alias("bucket"))
    p = e.where("event_type = 'purchase'").select("user_id", "ts", day.alias("bucket"))
    j = s.join(p, ["user_id", "bucket"]).where("ts > s_ts AND ts <= s_ts + INTERVAL 24 HOURS")
    return j.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))


# ------------------------------------------------------------- aggregates
@query("agg_partial_final", with_base(" SELECT ann, item, count(*) AS n FROM att JOIN di USING (tid) WHERE ann LIKE 'flag:%' GROUP BY 1, 2"))
def agg_partial_final(spark, d):
    """Counts summed in two steps over salted keys, as for a very frequent annotation."""
    j = b.att(spark, d).where("ann LIKE 'flag:%'").join(b.txn(spark, d), "tid").select("tid", "ann", F.explode("items").alias("item"))
    part = j.groupBy("ann", "item", F.pmod("tid", F.lit(8)).alias("salt")).agg(F.count(F.lit(1)).alias("n"))
    return part.groupBy("ann", "item").agg(F.sum("n").alias("n"))


@query("agg_distinct_tuples", with_base(" SELECT split_part(ann, ':', 1) AS family, count(DISTINCT tid) AS tuples, count(*) AS n FROM att GROUP BY 1"))
def agg_distinct_tuples(spark, d):
    return b.att(spark, d).groupBy(F.split("ann", ":")[0].alias("family")).agg(F.countDistinct("tid").alias("tuples"), F.count(F.lit(1)).alias("n"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return b.att(spark, d).agg(F.approx_count_distinct("ann", 0.02).alias("about"), F.countDistinct("ann").alias("exact"))


@query("agg_grouping_sets", with_base(" SELECT split_part(ann, ':', 1) AS family, region, count(*) AS n FROM att JOIN o9 USING (tid) GROUP BY GROUPING SETS ((split_part(ann, ':', 1), region), (split_part(ann, ':', 1)), ())"))
def agg_grouping_sets(spark, d):
    j = b.att(spark, d).join(b.relation(spark, d), "tid").select(F.split("ann", ":")[0].alias("family"), "region")
    return j.groupingSets([[F.col("family"), F.col("region")], [F.col("family")], []], "family", "region").agg(F.count(F.lit(1)).alias("n"))


@query("agg_rollup_hierarchy", with_base(f" SELECT CASE WHEN class = 'Others' THEN 'Others' ELSE 'Classed' END AS top, class, count(*) AS n FROM (SELECT {KEYWORD_SQL} AS class FROM com) GROUP BY ROLLUP (1, 2)"))
def agg_rollup_hierarchy(spark, d):
    c = b.comments(spark, d).select(b.g.keyword_class(F.col("text")).alias("class"))
    return c.withColumn("top", F.when(F.col("class") == "Others", "Others").otherwise("Classed")).rollup("top", "class").agg(F.count(F.lit(1)).alias("n"))


@query("agg_cube_rules", rules_query(select="kind, (n_both = n_lhs)::VARCHAR AS exact, count(*) AS n", where="true GROUP BY CUBE (1, 2)"))
def agg_cube_rules(spark, d):
    return b.rules(spark, d).select("kind", F.col("is_exact").cast("string").alias("exact")).cube("kind", "exact").agg(F.count(F.lit(1)).alias("n"))


@query("agg_sorted_union", with_base(" SELECT nation, segment, string_agg(DISTINCT ann, '|' ORDER BY ann) AS anns FROM o9 JOIN att USING (tid) GROUP BY 1, 2"))
def agg_sorted_union(spark, d):
    """Every annotation of a group's tuples once; null if they hold null ones alone."""
    j = b.relation(spark, d).join(b.att(spark, d), "tid")
    return j.groupBy("nation", "segment").agg(F.nullif(F.array_join(F.array_sort(F.collect_set("ann")), "|"), F.lit("")).alias("anns"))


# ------------------------------------------------------------- windows
ORDER_RULES = "round(n_both / n_lhs, 6) DESC, lhs"


@query("win_rank_rules_per_rhs", rules_query(select=f"rhs, lhs, kind, row_number() OVER (PARTITION BY rhs ORDER BY {ORDER_RULES}) AS r"))
def win_rank_rules_per_rhs(spark, d):
    w = Window.partitionBy("rhs").orderBy(F.desc("confidence"), "lhs")
    return b.rules(spark, d).select("rhs", "lhs", "kind", F.row_number().over(w).alias("r"))


@query("win_running_annotations", "SELECT event_id, user_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS so_far FROM events")
def win_running_annotations(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return _events(spark, d).select("event_id", "user_id", F.count(F.lit(1)).over(w).alias("so_far"))


@query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS day FROM events")
def win_range_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return _events(spark, d).withColumn("us", F.unix_micros("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("day"))


@query("win_lag_confidence", with_base(f", {b.DELTA_SQL}, {ROLES_SQL} SELECT kind, lhs, rhs, round(new_n_both / new_n_lhs, 6) - round(old_n_both / old_n_lhs, 6) > 0 AS rose FROM roles WHERE change = 'kept'"))
def win_lag_confidence(spark, d):
    k = b.delta_diff(spark, d).where("change = 'kept'")
    both = k.select("kind", "lhs", "rhs", F.lit(0).alias("t"), F.round(F.col("old_n_both") / F.col("old_n_lhs"), 6).alias("c")).unionByName(k.select("kind", "lhs", "rhs", F.lit(1).alias("t"), F.round(F.col("new_n_both") / F.col("new_n_lhs"), 6).alias("c")))
    w = Window.partitionBy("kind", "lhs", "rhs").orderBy("t")
    return both.withColumn("rose", F.col("c") - F.lag("c").over(w) > 0).where("t = 1").select("kind", "lhs", "rhs", "rose")


@query("win_ntile_strength", rules_query(select="rhs, lhs, kind, ntile(4) OVER (PARTITION BY kind ORDER BY round(n_both::DOUBLE * n_total / (n_lhs::DOUBLE * n_rhs), 6), lhs, rhs) AS quarter"))
def win_ntile_strength(spark, d):
    w = Window.partitionBy("kind").orderBy("lift", "lhs", "rhs")
    return b.rules(spark, d).select("rhs", "lhs", "kind", F.ntile(4).over(w).alias("quarter"))


# ------------------------------------------------------------- order and sets
@query("sort_pending", with_base(" SELECT tid, ann, round(n_both / n_lhs, 6) AS confidence FROM recs JOIN ir USING (rule_id) ORDER BY confidence DESC, tid, ann LIMIT 50", REC_BASE))
def sort_pending(spark, d):
    j = b.recommendations(spark, d).join(b.interesting_grules(spark, d).select("rule_id", "confidence"), "rule_id")
    return j.orderBy(F.desc("confidence"), "tid", "ann").select("tid", "ann", "confidence").limit(50)


@query("topk_rules", rules_query(select="lhs, rhs, n_both", where="true ORDER BY n_both DESC, lhs, rhs LIMIT 15"))
def topk_rules(spark, d):
    return b.rules(spark, d).orderBy(F.desc("n_both"), "lhs", "rhs").select("lhs", "rhs", "n_both").limit(15)


@query("limit_offset", rules_query(select="lhs, rhs, n_both", where="true ORDER BY n_both DESC, lhs, rhs LIMIT 10 OFFSET 10"))
def limit_offset(spark, d):
    return b.rules(spark, d).orderBy(F.desc("n_both"), "lhs", "rhs").select("lhs", "rhs", "n_both").offset(10).limit(10)


TWO = f"{GATT_SQL}, rel AS (SELECT ann AS x, 'class:' || class AS y FROM labels_of WHERE class <> 'Others' UNION ALL SELECT 'class:' || class, ann FROM labels_of WHERE class <> 'Others'), {rules_sql('att', 'r_')}, {rules_sql('gatt', 'g_', related='rel')}"
for _name, _op, _f in (("set_union_rules", "UNION", lambda x, y: x.union(y).distinct()), ("set_intersect_rules", "INTERSECT", lambda x, y: x.intersect(y)), ("set_except_rules", "EXCEPT", lambda x, y: x.subtract(y))):

    def _sets(spark, d, f=_f):
        cols = ["kind", "lhs", "rhs"]
        return f(b.grules(spark, d).select(*cols), b.rules(spark, d).select(*cols))

    query(_name, with_base(f" SELECT kind, lhs, rhs FROM g_rules {_op} SELECT kind, lhs, rhs FROM r_rules", TWO))(_sets)


# ------------------------------------------------------------- scalars
@query("str_item_keys", with_base(" SELECT item, count(*) AS n, length(item) AS chars FROM di GROUP BY item"))
def str_item_keys(spark, d):
    return b.txn(spark, d).select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("n")).withColumn("chars", F.length("item").cast("long"))


@query("str_keyword_class", with_base(f" SELECT text, {KEYWORD_SQL} AS class FROM com WHERE true_class <> 'Others' GROUP BY text"))
def str_keyword_class(spark, d):
    return b.comments(spark, d).where("true_class <> 'Others'").select("text").distinct().withColumn("class", b.g.keyword_class(F.col("text")))


LICENSE = r"[^\n]*[Ll]icen[sc]ed? under[^\n]*"


@query("str_license_extract", f"SELECT doc_id, regexp_extract(text, '{LICENSE}') AS line FROM documents WHERE regexp_matches(text, '{LICENSE}')")
def str_license_extract(spark, d):
    return table(spark, d, "documents").where(F.col("text").rlike(LICENSE)).select("doc_id", F.regexp_extract("text", LICENSE, 0).alias("line"))


@query("date_parts", with_base(" SELECT yr, mo, count(*) AS n FROM o9 GROUP BY 1, 2"))
def date_parts(spark, d):
    return table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("yr"), F.month("o_orderdate").alias("mo")).agg(F.count(F.lit(1)).alias("n"))


@query("date_trunc_counts", "SELECT event_type, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1, 2")
def date_trunc_counts(spark, d):
    e = _events(spark, d)
    return e.groupBy("event_type", F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count(F.lit(1)).alias("n"))


@query("math_bands_mod", "SELECT floor(log2(o_totalprice))::BIGINT AS band, o_orderkey % 7 AS m, count(*) AS n FROM orders WHERE o_totalprice >= 1 GROUP BY 1, 2")
def math_bands_mod(spark, d):
    o = table(spark, d, "orders").where("o_totalprice >= 1")
    return o.groupBy(F.floor(F.log2("o_totalprice")).alias("band"), F.pmod("o_orderkey", F.lit(7)).alias("m")).agg(F.count(F.lit(1)).alias("n"))


@query("arr_contains_lhs", with_base(" SELECT count(*) AS n FROM (SELECT tid FROM di WHERE item IN ('status:F', 'segment:BUILDING') GROUP BY 1 HAVING count(*) = 2)"))
def arr_contains_lhs(spark, d):
    want = F.array(F.lit("status:F"), F.lit("segment:BUILDING"))
    return b.txn(spark, d).where(F.forall(want, lambda x: F.array_contains("items", x))).agg(F.count(F.lit(1)).alias("n"))


@query("arr_except_missing", with_base(" SELECT tid, 2 - count(*) FILTER (item IN ('status:F', 'segment:BUILDING')) AS missing FROM di GROUP BY tid"))
def arr_except_missing(spark, d):
    want = F.array(F.lit("status:F"), F.lit("segment:BUILDING"))
    return b.txn(spark, d).select("tid", F.size(F.array_except(want, "items")).cast("long").alias("missing"))


@query("arr_explode_subsets", with_base(" SELECT x.item || '&' || y.item AS pair, count(*) AS n FROM di x JOIN di y ON x.tid = y.tid AND x.item < y.item GROUP BY 1"))
def arr_explode_subsets(spark, d):
    pairs = F.flatten(F.transform("items", lambda x, i: F.transform(F.slice("items", i + 2, F.size("items")), lambda y: F.concat_ws("&", x, y))))
    return b.txn(spark, d).select(F.explode(pairs).alias("pair")).groupBy("pair").agg(F.count(F.lit(1)).alias("n"))


@query("map_item_map", with_base(" SELECT nation AS value, count(*) AS n FROM o9 GROUP BY 1"))
def map_item_map(spark, d):
    pairs = F.map_from_entries(F.transform("items", lambda x: F.struct(F.substring_index(x, ":", 1), F.regexp_replace(x, "^[^:]*:", ""))))
    return b.txn(spark, d).select(F.element_at(pairs, F.lit("nation")).alias("value")).groupBy("value").agg(F.count(F.lit(1)).alias("n"))


@query("json_event_props", "SELECT (props::JSON ->> '$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
def json_event_props(spark, d):
    return table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("json_evidence", rules_query(select="lhs, rhs, round(n_both / n_lhs, 6) AS confidence, n_both"))
def json_evidence(spark, d):
    j = b.rules(spark, d).select(F.to_json(F.struct("lhs", "rhs", "confidence", "n_both")).alias("j"))
    return j.select(F.from_json("j", "lhs string, rhs string, confidence double, n_both long").alias("x")).select("x.*")


# ------------------------------------------------------------- streams
@query("stream_tumbling", f"SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1, 2")
def stream_tumbling(spark, d):
    """Windows closed by the watermark at the end; the last ones stay open."""
    return st.drain(st.windowed(st.event_stream(spark, table(spark, d, "events")), "1 hour")).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("stream_sliding", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * k, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(6) r(k) WHERE date_trunc('hour', ts) - INTERVAL 1 HOUR * k + INTERVAL 6 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1, 2")
def stream_sliding(spark, d):
    return st.drain(st.windowed(st.event_stream(spark, table(spark, d, "events")), "6 hours", "1 hour")).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("stream_session", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS first FROM events),
s AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR""")
def stream_session(spark, d):
    return st.drain(st.sessions(st.event_stream(spark, table(spark, d, "events")))).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("stream_late_drop", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_late_drop(spark, d):
    """All events, then rows far behind the watermark: these are dropped, so counts equal the batch's."""
    e = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    path = io.fresh_path(spark, "late")
    e.repartition(1).write.parquet(path)
    end = e.agg(F.max("ts")).first()[0]
    # A batch is held against the watermark that the batch before it began with; a tick between moves it on.
    e.limit(1).withColumn("ts", F.lit(end) + F.expr("INTERVAL 1 DAY")).withColumn("event_type", F.lit("end")).repartition(1).write.mode("append").parquet(path)
    e.limit(20).withColumn("ts", F.lit(end) - F.expr("INTERVAL 30 DAYS")).repartition(1).write.mode("append").parquet(path)
    # One day after everything closes every window.
    e.limit(1).withColumn("ts", F.lit(end) + F.expr("INTERVAL 2 DAYS")).withColumn("event_type", F.lit("end")).repartition(1).write.mode("append").parquet(path)
    s = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(path)
    return st.drain(st.windowed(s, "1 hour")).groupBy("event_type").agg(F.sum("n").alias("n")).where("event_type <> 'end'")


@query("stream_ann_freq", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_ann_freq(spark, d):
    s = st.event_stream(spark, table(spark, d, "events"))
    return st.drain(s.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "complete")


@query("stream_insert", with_base(" SELECT tid, ann, rule_id, status FROM recs WHERE tid % 10 = 3", REC_BASE))
def stream_insert(spark, d):
    return st.recommend_on_insert(st.stream_of(_new(spark, d)), b.interesting_grules(spark, d).where("kind = 'd2a'"), b.gatt(spark, d))


@query("stream_delta", rules_query(select=SHORT))
def stream_delta(spark, d):
    return st.apply_delta_stream(b.before_delta(spark, d), st.stream_of(b.delta(spark, d), 2)).rules().select(*SHORT.split(", "))


@query("stream_dedup_replay", with_base(" SELECT count(*) AS n FROM att"))
def stream_dedup_replay(spark, d):
    """The same batch twice: the second adds nothing."""
    twice = b.delta(spark, d).unionByName(b.delta(spark, d))
    s = st.apply_delta_stream(b.before_delta(spark, d), st.stream_of(twice, 2))
    return s.att.agg(F.count(F.lit(1)).alias("n"))


# ------------------------------------------------------------- user functions
@query("udf_text_score")
def udf_text_score(spark, d):
    return b.comments(spark, d).select("tid", udfs.keyword_score("text").alias("score"))


@query("sql_udf_item", with_base(" SELECT item, count(*) AS n FROM di WHERE item LIKE 'nation:%' GROUP BY 1"))
def sql_udf_item(spark, d):
    udfs.register_sql(spark)
    b.relation(spark, d).createOrReplaceTempView("orders9_view")
    return spark.sql("SELECT item_key('nation', nation) AS item, count(*) AS n FROM orders9_view GROUP BY 1")


@query("udtf_subsets", with_base(" SELECT x.item || '&' || y.item AS pair, count(*) AS n FROM di x JOIN di y ON x.tid = y.tid AND x.item < y.item GROUP BY 1"))
def udtf_subsets(spark, d):
    spark.udtf.register("candidate_pairs", udfs.CandidatePairs)
    b.txn(spark, d).createOrReplaceTempView("txn_view")
    return spark.sql("SELECT pair, count(*) AS n FROM txn_view, LATERAL candidate_pairs(items) GROUP BY pair")


@query("udaf_ann_union", with_base(" SELECT region, string_agg(DISTINCT ann, '|' ORDER BY ann) AS anns FROM o9 JOIN att USING (tid) WHERE ann LIKE 'ref:%' GROUP BY 1"))
def udaf_ann_union(spark, d):
    j = b.relation(spark, d).join(b.att(spark, d).where("ann LIKE 'ref:%'"), "tid").select("region", "ann").distinct()
    return j.groupBy("region").agg(udfs.sorted_union("ann").alias("anns"))


# ------------------------------------------------------------- further relations
@query("documents_relation", """WITH a AS (SELECT doc_id AS tid, 'quality:' || quality AS ann FROM labels UNION SELECT doc_id, 'toxic:' || toxic FROM labels UNION SELECT doc_id, 'license' FROM documents WHERE regexp_matches(text, '[Ll]icen[sc]ed? under')),
i AS (SELECT doc_id AS tid, 'lang:' || lang AS item FROM documents UNION ALL SELECT doc_id, 'source:' || source FROM documents UNION ALL SELECT doc_id, 'size:' || (floor(log2(greatest(n_chars, 1)))::INT) FROM documents)
SELECT ann, item AS pattern, count(*) AS n FROM a JOIN i USING (tid) GROUP BY 1, 2 HAVING count(*) * 100 >= (SELECT count(*) FROM documents)""")
def documents_relation(spark, d):
    """The same miner on another relation: documents with labels and licence findings."""
    docs, lab = table(spark, d, "documents"), table(spark, d, "labels")
    r = docs.select(F.col("doc_id").alias("tid"), "lang", "source", F.floor(F.log2(F.greatest("n_chars", F.lit(1)))).cast("int").alias("size"))
    a = lab.select(F.col("doc_id").alias("tid"), F.explode(F.array(F.concat(F.lit("quality:"), F.col("quality").cast("string")), F.concat(F.lit("toxic:"), F.col("toxic").cast("string")))).alias("ann"))
    a = a.unionByName(docs.where(F.col("text").rlike("[Ll]icen[sc]ed? under")).select(F.col("doc_id").alias("tid"), F.lit("license").alias("ann"))).distinct()
    t = m.itemize(r, ["lang", "source", "size"])
    p = m.mine_d2a(t, a, t.count(), m.Fraction(1, 100), max_len=1)
    return p.select("ann", m.text("pattern").alias("pattern"), "n")


@query("lineitem_relation", """WITH l AS (SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS tid, * FROM lineitem JOIN part ON l_partkey = p_partkey),
i AS (SELECT tid, 'brand:' || p_brand AS item FROM l UNION ALL SELECT tid, 'flag:' || l_returnflag FROM l UNION ALL SELECT tid, 'line:' || l_linestatus FROM l)
SELECT 'supp:' || l_suppkey AS ann, item AS pattern, count(*) AS n FROM l JOIN i USING (tid) GROUP BY 1, 2 HAVING count(*) * 1000 >= 2 * (SELECT count(*) FROM l)""")
def lineitem_relation(spark, d):
    j = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    # Rows have no key; a hash of the whole row and its copy number is one that any layout gives again.
    j = j.withColumn("tid", F.monotonically_increasing_id())
    j = io.durable(j.select("tid", F.col("p_brand").alias("brand"), F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("line"), "l_suppkey"), "lines")
    t, a = m.itemize(j, ["brand", "flag", "line"]), j.select("tid", F.concat(F.lit("supp:"), F.col("l_suppkey").cast("string")).alias("ann"))
    return m.mine_d2a(t, a, t.count(), max_len=1).select("ann", m.text("pattern").alias("pattern"), "n")


@query("link_annotations", "SELECT c_custkey AS tid, 'link:' || url AS ann FROM customer JOIN pages ON c_custkey = page_id % (SELECT count(*) FROM customer)")
def link_annotations(spark, d):
    c, p = table(spark, d, "customer"), table(spark, d, "pages")
    n = c.count()
    return p.select(F.pmod("page_id", F.lit(n)).alias("c_custkey"), F.concat(F.lit("link:"), "url").alias("ann")).join(c.select("c_custkey"), "c_custkey").select(F.col("c_custkey").alias("tid"), "ann")
