"""Annotated relations derived from the given tables by integer arithmetic, as DataFrames and as SQL."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .io import small, table

DATA_COLUMNS = ["status", "priority", "yr", "mo", "price_band", "segment", "nation", "region", "acct_band"]

#: Classes with their months, phrases and keywords.
CLASSES = {
    "Invalidation": (0, ["value looks wrong", "this entry is incorrect", "invalid amount here", "wrong unit used"], ["wrong", "incorrect", "invalid"]),
    "Provenance": (7, ["source is the branch ledger", "generated from monthly feed", "imported from source file", "derived from a scan"], ["source", "generated from", "imported from", "derived from"]),
    "Question": (14, ["why is this so high?", "who approved this?", "can someone explain?", "what does this mean?"], ["why", "who", "can someone", "what"]),
    "MissingInfo": (21, ["missing contact details", "needs more investigation", "value is missing", "incomplete record"], ["missing", "needs more", "incomplete"]),
}
OTHERS = "Others"


def orders9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per order: key, nine data columns, and the two integers the planted rules use."""
    o, c, n, r = (table(spark, sf_dir, t) for t in ("orders", "customer", "nation", "region"))
    c = small(c)
    j = o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)
    return j.select(
        F.col("o_orderkey").cast("long").alias("tid"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"),
        F.year("o_orderdate").alias("yr"), F.month("o_orderdate").alias("mo"), F.floor(F.col("o_totalprice") / 50000).cast("int").alias("price_band"),
        F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"), F.floor(F.col("c_acctbal") / 2000).cast("int").alias("acct_band"),
        F.col("n_nationkey").cast("long").alias("nk"), F.length("c_mktsegment").cast("long").alias("len"),
    )


ORDERS9_SQL = """o9 AS (
  SELECT o_orderkey::BIGINT AS tid, o_orderstatus AS status, o_orderpriority AS priority, year(o_orderdate)::INT AS yr, month(o_orderdate)::INT AS mo,
    floor(o_totalprice / 50000)::INT AS price_band, c_mktsegment AS segment, n_name AS nation, r_name AS region, floor(c_acctbal / 2000)::INT AS acct_band,
    n_nationkey::BIGINT AS nk, length(c_mktsegment)::BIGINT AS len
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""


def _class_of(month: Column) -> Column:
    out = F.lit(None).cast("string")
    for name, (at, _, _) in CLASSES.items():
        out = F.when(month == at, name).otherwise(out)
    return out


def comments(o9: DataFrame) -> DataFrame:
    """(tid, text, true_class) of the planted free-text comments."""
    tid, month = F.col("tid"), (F.col("yr") * 12 + F.col("mo")) % 28
    cls = _class_of(month)
    phrase = F.lit(None).cast("string")
    for name, (_, phrases, _) in CLASSES.items():
        phrase = F.when(cls == name, F.element_at(F.array(*map(F.lit, phrases)), ((tid * 7) % 4 + 1).cast("int"))).otherwise(phrase)
    classed = o9.where(cls.isNotNull() & ((tid * 11) % 100 >= 3)).select("tid", F.concat(phrase, F.lit(" #"), (tid % 97).cast("string")).alias("text"), cls.alias("true_class"))
    notes = o9.where(tid % 3 == 0).select("tid", F.concat(F.lit("note "), (tid * 37 % 5000).cast("string")).alias("text"), F.lit(OTHERS).alias("true_class"))
    return classed.unionByName(notes)


def attachments(spark: SparkSession, sf_dir: str, o9: DataFrame | None = None) -> DataFrame:
    """Distinct (tid, ann) of the five planted families."""
    o9 = orders9(spark, sf_dir) if o9 is None else o9
    tid, nk, ln = F.col("tid"), F.col("nk"), F.col("len")
    cell = F.concat_ws(":", "nation", "segment")
    has_pub = (tid * 31 + nk * 17 + ln * 13) % 100 >= (nk * 7 + ln) % 9
    pub = o9.where(has_pub).select("tid", F.concat(F.lit("pub:"), cell).alias("ann"))
    ref = o9.where(has_pub & (nk % 3 == 0) & ((tid * 13 + nk) % 100 >= 2)).select("tid", F.concat(F.lit("ref:"), cell).alias("ann"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").cast("long").alias("tid"), "l_quantity", "l_linenumber", "l_suppkey")
    per = lines.groupBy("tid").agg(F.sum("l_quantity").alias("q"), F.count(F.lit(1)).alias("n"))
    flags = per.select("tid", F.explode(F.array_compact(F.array(F.when(F.col("q") > 300, "flag:bulk"), F.when(F.col("n") >= 7, "flag:many")))).alias("ann"))
    supp = lines.where("l_linenumber = 1").select("tid", F.concat(F.lit("supp:"), F.col("l_suppkey").cast("string")).alias("ann"))
    com = comments(o9).select("tid", F.concat(F.lit("com:"), "text").alias("ann"))
    # Lines may name orders that the relation lacks.
    rest = flags.unionByName(supp).join(o9.select("tid"), "tid", "left_semi")
    return pub.unionByName(ref).unionByName(rest).unionByName(com).distinct()


def _sql_list(words: list[str]) -> str:
    return "[" + ", ".join("'" + w.replace("'", "''") + "'" for w in words) + "]"


COMMENTS_SQL = "com AS (" + " UNION ALL ".join(
    f"SELECT tid, ({_sql_list(p)})[(tid * 7) % 4 + 1] || ' #' || (tid % 97) AS text, '{c}' AS true_class FROM o9 WHERE (yr * 12 + mo) % 28 = {at} AND (tid * 11) % 100 >= 3" for c, (at, p, _) in CLASSES.items()
) + " UNION ALL SELECT tid, 'note ' || (tid * 37 % 5000), 'Others' FROM o9 WHERE tid % 3 = 0)"
ATT_SQL = """att AS (
  SELECT tid, 'pub:' || nation || ':' || segment AS ann FROM o9 WHERE (tid * 31 + nk * 17 + len * 13) % 100 >= (nk * 7 + len) % 9
  UNION SELECT tid, 'ref:' || nation || ':' || segment FROM o9 WHERE (tid * 31 + nk * 17 + len * 13) % 100 >= (nk * 7 + len) % 9 AND nk % 3 = 0 AND (tid * 13 + nk) % 100 >= 2
  UNION SELECT l_orderkey::BIGINT, 'flag:bulk' FROM lineitem WHERE l_orderkey IN (SELECT tid FROM o9) GROUP BY 1 HAVING sum(l_quantity) > 300
  UNION SELECT l_orderkey::BIGINT, 'flag:many' FROM lineitem WHERE l_orderkey IN (SELECT tid FROM o9) GROUP BY 1 HAVING count(*) >= 7
  UNION SELECT l_orderkey::BIGINT, 'supp:' || l_suppkey FROM lineitem WHERE l_linenumber = 1 AND l_orderkey IN (SELECT tid FROM o9)
  UNION SELECT tid, 'com:' || text FROM com)"""
BASE_SQL = f"{ORDERS9_SQL}, {COMMENTS_SQL}, {ATT_SQL}"
ITEMS_SQL = "di AS (" + " UNION ALL ".join(f"SELECT tid, '{c}:' || {c} AS item FROM o9 WHERE {c} IS NOT NULL" for c in DATA_COLUMNS) + ")"
