"""Rules put to use: matching tuples, keeping recommendations in step with the rules, curation."""
from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.tally import lookup
from ..sources.io import durable, small

#: Records of a rule index that workers hold.
INDEX_RECORDS = 50_000

STATES = ("pending", "approved", "rejected", "withdrawn")


def rule_lhs(rules: DataFrame) -> DataFrame:
    """The index: one record per rule and left-side member."""
    parts = F.split("lhs", "&")
    return rules.select("rule_id", F.col("rhs").alias("ann"), F.size(parts).alias("lhs_len"), F.explode(parts).alias("item"))


def match_indexed(tuples: DataFrame, rules: DataFrame) -> DataFrame:
    """(tid, rule_id, ann): tuples (tid, items) that hold a whole left side, by lookup of each item.

    An index of up to ``INDEX_RECORDS`` goes to the workers, which look up and count within a tuple, so that no hit is
    shuffled; a longer one is joined.
    """
    index = rule_lhs(rules)
    if (n := index.count()) <= INDEX_RECORDS:
        return lookup(tuples, index.collect())
    hits = tuples.select("tid", F.explode("items").alias("item")).join(small(index, n), "item")
    full = hits.groupBy("tid", "rule_id", "ann").agg(F.count(F.lit(1)).alias("n"), F.first("lhs_len").alias("lhs_len"))
    return full.where("n = lhs_len").select("tid", "rule_id", "ann")


def match_scan(tuples: DataFrame, rules: DataFrame) -> DataFrame:
    """The baseline without index: every rule against every tuple. The rule table is checked to be small."""
    if (n := rules.count()) > 100_000:
        raise ValueError(f"{n} rules are too many to scan; use match_indexed")
    r = F.broadcast(rules.select("rule_id", F.col("rhs").alias("ann"), F.split("lhs", "&").alias("parts")))
    return tuples.join(r, F.size(F.array_except("parts", "items")) == 0).select("tid", "rule_id", "ann")


def match_anchor(tuples: DataFrame, rules: DataFrame, item_counts: DataFrame) -> DataFrame:
    """Lookup by the rarest member of each left side only, then containment."""
    w = Window.partitionBy("rule_id").orderBy("n", "item")
    rare = rule_lhs(rules).join(item_counts.select("item", "n"), "item", "left").withColumn("n", F.coalesce("n", F.lit(0))).withColumn("r", F.row_number().over(w)).where("r = 1")
    index = rare.select("rule_id", "ann", F.col("item").alias("anchor")).join(rules.select("rule_id", F.split("lhs", "&").alias("parts")), "rule_id")
    hits = tuples.select("tid", "items", F.explode("items").alias("anchor")).join(small(index), "anchor")
    return hits.where(F.forall("parts", lambda x: F.array_contains("items", x))).select("tid", "rule_id", "ann")


def match(tuples: DataFrame, rules: DataFrame, scan_below: int = 20) -> DataFrame:
    """Scan for very few rules, index else."""
    return (match_scan if rules.count() < scan_below else match_indexed)(tuples, rules)


def recommend_for(tuples: DataFrame, rules: DataFrame, att: DataFrame, anns: DataFrame | None = None) -> DataFrame:
    """(tid, ann, rule_id, status): left side present, right side absent. ``anns`` adds annotation items to tuples."""
    if anns is not None:
        sets = anns.groupBy("tid").agg(F.collect_set("ann").alias("_a"))
        tuples = tuples.join(sets, "tid", "left").select("tid", F.concat("items", F.coalesce("_a", F.array().cast("array<string>"))).alias("items"))
    missing = match_indexed(tuples, rules).join(att, ["tid", "ann"], "left_anti")
    return missing.select("tid", "ann", "rule_id", F.lit("pending").alias("status"))


def search_missing(relation: DataFrame, att: DataFrame, lhs: str, rhs: str, key: str = "tid") -> DataFrame:
    """One new rule: a conjunctive equality query on the table, then the check for the missing annotation."""
    cond = F.lit(True)
    for part in lhs.split("&"):
        column, value = part.split(":", 1)
        cond &= F.col(column).cast("string") == value
    found = relation.where(cond).select(F.col(key).alias("tid"))
    return found.join(att.where(F.col("ann") == rhs), "tid", "left_anti").select("tid", F.lit(rhs).alias("ann"))


def sync_recommendations(recs: DataFrame, diff: DataFrame, tuples: DataFrame, rules: DataFrame, att: DataFrame) -> DataFrame:
    """After a rule change: pending ones of invalid rules are withdrawn, new rules are searched, the rest stays.

    ``diff`` (rule_id, change); approved and rejected recommendations stay as they are.
    """
    gone = diff.where("change = 'invalid'").select("rule_id").withColumn("_gone", F.lit(True))
    kept = recs.join(gone, "rule_id", "left").withColumn("status", F.when(F.col("_gone") & (F.col("status") == "pending"), "withdrawn").otherwise(F.col("status"))).drop("_gone")
    fresh = recommend_for(tuples, rules.join(diff.where("change = 'new'").select("rule_id"), "rule_id", "left_semi"), att)
    fresh = fresh.join(recs, ["tid", "ann", "rule_id"], "left_anti")
    return kept.select("tid", "ann", "rule_id", "status").unionByName(fresh)


def decide(recs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Apply (tid, ann, accept) to pending recommendations; every supporting rule's row gets the verdict."""
    j = recs.join(verdicts, ["tid", "ann"], "left")
    status = F.when((F.col("status") == "pending") & F.col("accept").isNotNull(), F.when(F.col("accept"), "approved").otherwise("rejected")).otherwise(F.col("status"))
    return j.select("tid", "ann", "rule_id", status.alias("status"))


def accepted_delta(recs: DataFrame) -> DataFrame:
    """Approved recommendations as a batch of new attachments for the maintenance step."""
    return recs.where("status = 'approved'").select("tid", "ann").distinct()


def pending(recs: DataFrame, rules: DataFrame, scope: DataFrame | None = None, order_by: str = "confidence") -> DataFrame:
    """Pending recommendations with their rule, best first; ``scope`` (tid) limits them to a statement's rows."""
    p = recs.where("status = 'pending'")
    p = p if scope is None else p.join(scope.select("tid"), "tid", "left_semi")
    return p.join(rules.select("rule_id", "lhs", "support", "confidence", "lift", "conviction"), "rule_id").orderBy(F.desc(order_by), "tid", "ann", "rule_id")


def evidence(recs: DataFrame, rules: DataFrame) -> DataFrame:
    """Per (tid, ann) its supporting rules with the four measures."""
    j = recs.join(rules.select("rule_id", "lhs", "support", "confidence", "lift", "conviction"), "rule_id")
    return j.groupBy("tid", "ann").agg(F.array_sort(F.collect_list(F.struct("lhs", "support", "confidence", "lift", "conviction"))).alias("rules"), F.count(F.lit(1)).alias("n_rules"), F.max("confidence").alias("best_confidence"))


def top_rules(rules: DataFrame, k: int, exact_last: bool = True) -> DataFrame:
    """The k strongest by confidence, lift, support, then text. Exact rules miss no stored attachment, so may go last."""
    first = [F.col("is_exact").asc()] if exact_last else []
    return rules.orderBy(*first, F.desc("confidence"), F.desc("lift"), F.desc("support"), "lhs", "rhs").limit(k)


def approvals_by_top(recs: DataFrame, rules: DataFrame, ks: list[int], exact_last: bool = True) -> DataFrame:
    """(k, n_rules, n_with_approval, pct): rules among the strongest k that earned an approval."""
    first = [F.col("is_exact").asc()] if exact_last else []
    top = rules.orderBy(*first, F.desc("confidence"), F.desc("lift"), F.desc("support"), "lhs", "rhs").limit(max(ks))
    ranked = durable(top, "top").withColumn("r", F.row_number().over(Window.orderBy(*first, F.desc("confidence"), F.desc("lift"), F.desc("support"), "lhs", "rhs")))
    ok = recs.where("status = 'approved'").select("rule_id").distinct().withColumn("ok", F.lit(1))
    grid = recs.sparkSession.createDataFrame([(k,) for k in ks], "k int")
    j = ranked.join(ok, "rule_id", "left").join(F.broadcast(grid), F.col("r") <= F.col("k"))
    out = j.groupBy("k").agg(F.count(F.lit(1)).alias("n_rules"), F.coalesce(F.sum("ok"), F.lit(0)).alias("n_with_approval"))
    return out.withColumn("pct", F.round(F.col("n_with_approval") * 100.0 / F.col("k"), 6))
