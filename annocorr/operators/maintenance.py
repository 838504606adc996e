"""Rules kept current under the three kinds of change, without mining again.

State holds the frequent data patterns, the frequent (annotation, data pattern) pairs and the frequent annotation sets,
each with its exact count, and the frequency of every annotation. Rules follow from these by joins, so lift and
conviction are judged anew after every batch (they may turn either way where support and confidence cannot).

Large tables grow by append: a batch is written beside what is there, and the parts are written together once there are
``MOST_PARTS`` of them. The annotation index (annotation to tuples with their items, in folders by a bucket of the
annotation) is what discovery reads: of the buckets that hold a newly annotated, frequent annotation, nothing else.
"""
from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import CONFIDENCE, SUPPORT, Fraction, at_least
from ..sources.io import durable, fresh_path, judged, large, step
from . import mining as m

#: Folders of the annotation index; appended parts after which a table is written anew.
BUCKETS, MOST_PARTS = 64, 16


@dataclass(frozen=True)
class State:
    txn: DataFrame  # tid, items
    att: DataFrame  # tid, ann
    total: int
    ann_freq: DataFrame  # ann, n
    data: DataFrame  # pattern, n
    pairs: DataFrame  # ann, pattern, n
    sets: DataFrame  # pattern, n
    index: DataFrame | None  # ann, tid, items, bucket; None until a batch of annotations asks for it
    min_support: Fraction = SUPPORT
    min_confidence: Fraction = CONFIDENCE
    max_len: int = 2
    parts: int = 1  # appended parts of txn, att and index

    def indexed(self) -> DataFrame:
        """The annotation index, written when first asked for: cases 1 and 2 and the rules do not read it."""
        if self.index is None:
            object.__setattr__(self, "index", index_part(self.att.join(self.txn, "tid")))
        return self.index

    def rules(self) -> DataFrame:
        """Every valid rule with its four counts, from the stored counts alone."""
        nl = self.data.select("pattern", F.col("n").alias("n_lhs"))
        d2a = self.pairs.withColumnRenamed("n", "n_both").join(nl, "pattern").join(self.ann_freq.withColumnRenamed("n", "n_rhs"), "ann")
        d2a = d2a.where(at_least(F.col("n_both"), F.col("n_lhs"), self.min_confidence))
        d2a = d2a.select(F.lit("d2a").alias("kind"), m.text("pattern").alias("lhs"), F.col("ann").alias("rhs"), "n_both", "n_lhs", "n_rhs", F.lit(self.total).cast("long").alias("n_total"))
        return d2a.unionByName(m.rules_a2a(self.sets, self.total, self.min_confidence))


def _none():
    return F.array().cast("array<string>")


def index_part(held: DataFrame) -> DataFrame:
    """Of (ann, tid, items) a written part of the annotation index, in one folder per bucket."""
    path = fresh_path(held.sparkSession, "annotation-index")
    rows = held.select("ann", "tid", "items", F.pmod(F.xxhash64("ann"), F.lit(BUCKETS)).cast("int").alias("bucket"))
    rows.repartition("bucket").sortWithinPartitions("bucket", "ann").write.partitionBy("bucket").parquet(path)
    return judged(held.sparkSession.read.schema(rows.schema).parquet(path))


def holders(index: DataFrame, anns: DataFrame) -> DataFrame:
    """(ann, tid, items) of some annotations; opens their folders only."""
    buckets = anns.select(F.pmod(F.xxhash64("ann"), F.lit(BUCKETS)).cast("int").alias("b")).distinct().collect()  # at most BUCKETS
    return index.where(F.col("bucket").isin([r["b"] for r in buckets])).join(m.small(anns.select("ann")), "ann", "left_semi").select("ann", "tid", "items")


def build_state(txn: DataFrame, att: DataFrame, min_support: Fraction = SUPPORT, min_confidence: Fraction = CONFIDENCE, max_len: int = 2, single: bool = False) -> State:
    """``single``: no attachment stands twice, as is known."""
    txn, att = step(txn, "txn"), step(att if single else att.distinct(), "att")
    total = txn.count()
    return State(
        txn, att, total, durable(m.annotation_counts(att), "ann-freq"), m.frequent_data_patterns(txn, total, min_support, max_len),
        m.mine_d2a(txn, att, total, min_support, max_len), m.mine_a2a(att, total, min_support, max_len + 1), None, min_support, min_confidence, max_len,
    )


def appended(s: State, txn: DataFrame | None = None, att: DataFrame | None = None, index: DataFrame | None = None) -> dict:
    """The state's large tables with a written batch beside them; written together when parts are many."""
    beside = lambda old, part: old if part is None else large(old.unionByName(part))  # noqa: E731 (a union drops its parts' hints)
    new = {"txn": beside(s.txn, txn), "att": beside(s.att, att), "index": s.index if s.index is None else beside(s.index, index)}
    if s.parts < MOST_PARTS:
        return new | {"parts": s.parts + 1}
    return {"txn": durable(new["txn"], "txn"), "att": durable(new["att"], "att"), "index": new["index"] if s.index is None else index_part(new["index"]), "parts": 1}


def classify_change(state: State, tuples: DataFrame | None, att: DataFrame | None) -> DataFrame:
    """(tid, change): case1 new and bare, case2 new and annotated, case3 old tuple with new annotations."""
    old = state.txn.select("tid")
    new = tuples.select("tid") if tuples is not None else old.limit(0)
    ann = att.select("tid").distinct() if att is not None else old.limit(0)
    fresh = new.join(old, "tid", "left_anti")
    one = fresh.join(ann, "tid", "left_anti").withColumn("change", F.lit("case1"))
    two = fresh.join(ann, "tid", "left_semi").withColumn("change", F.lit("case2"))
    three = ann.join(old, "tid", "left_semi").withColumn("change", F.lit("case3"))
    return one.unionByName(two).unionByName(three)


def _frequent(counts: DataFrame, total: int, limit: Fraction) -> DataFrame:
    return counts.where(at_least(F.col("n"), F.lit(total), limit))


def _add(stored: DataFrame, gained: DataFrame, keys: list[str]) -> DataFrame:
    g = gained.groupBy(*keys).agg(F.sum("n").alias("g"))
    return stored.join(g, keys, "left").select(*keys, (F.col("n") + F.coalesce("g", F.lit(0))).alias("n"))


def count_pairs(txn: DataFrame, att: DataFrame, wanted: DataFrame) -> DataFrame:
    """(ann, pattern, n): tuples with the annotation that hold each wanted data pattern."""
    wanted = durable(wanted.select("ann", "pattern").distinct(), "wanted-pairs")
    held = att.join(m.small(wanted.select("ann").distinct()), "ann", "left_semi")
    return m.count_wanted(durable(txn.join(held, "tid").select("ann", F.col("items").alias("rest")), "held-pairs"), ["ann"], wanted)


def _border(stored: DataFrame, gained: DataFrame, fresh: DataFrame, count_old, keys: list[str]) -> DataFrame:
    """Stored counts plus the batch's; patterns frequent in the batch but unknown are counted once on old data."""
    unknown = durable(fresh.join(stored.select(*keys), keys, "left_anti"), "unknown")
    old = count_old(unknown.select(*keys))
    return _add(stored, gained, keys).unionByName(_add(unknown, old, keys))


def apply_unannotated(s: State, tuples: DataFrame) -> State:
    """Case 1: bare tuples. Pair and set counts stand; only N and left sides grow."""
    txn = durable(tuples.join(s.txn.select("tid"), "tid", "left_anti"), "case1")
    added = txn.count()
    total = s.total + added
    fresh = m.frequent_data_patterns(txn, added, s.min_support, s.max_len) if added else s.data.limit(0)
    data = _border(s.data, m.count_patterns(txn, s.data), fresh, lambda w: m.count_patterns(s.txn, w), ["pattern"])
    keep = lambda d, name: durable(_frequent(d, total, s.min_support), name)
    return replace(s, total=total, data=keep(data, "data"), pairs=keep(s.pairs, "pairs"), sets=keep(s.sets, "sets"), **appended(s, txn))


def apply_annotated(s: State, tuples: DataFrame, att: DataFrame) -> State:
    """Case 2: new tuples with annotations. What turns frequent overall must be frequent in the batch."""
    txn = durable(tuples.join(s.txn.select("tid"), "tid", "left_anti"), "case2")
    new = durable(att.distinct().join(txn.select("tid"), "tid", "left_semi"), "case2-att")
    added = txn.count()
    total = s.total + added
    if not added:
        return s
    data = _border(s.data, m.count_patterns(txn, s.data), m.frequent_data_patterns(txn, added, s.min_support, s.max_len), lambda w: m.count_patterns(s.txn, w), ["pattern"])
    pairs = _border(s.pairs, count_pairs(txn, new, s.pairs), m.mine_d2a(txn, new, added, s.min_support, s.max_len), lambda w: count_pairs(s.txn, s.att, w), ["ann", "pattern"])
    mine = m.annotation_sets(new)
    old_sets = m.annotation_sets(s.att)
    sets = _border(s.sets, m.count_patterns(mine, s.sets, "anns"), m.mine_a2a(new, added, s.min_support, s.max_len + 1), lambda w: m.count_patterns(old_sets, w, "anns"), ["pattern"])
    keep = lambda d, name: durable(_frequent(d, total, s.min_support), name)
    return replace(
        s, total=total, ann_freq=update_ann_freq(s.ann_freq, new), data=keep(data, "data"), pairs=keep(pairs, "pairs"), sets=keep(sets, "sets"),
        **appended(s, txn, new, None if s.index is None else index_part(new.join(txn, "tid"))),
    )


def update_ann_freq(freq: DataFrame, delta: DataFrame) -> DataFrame:
    d = m.annotation_counts(delta).withColumnRenamed("n", "d")
    both = freq.join(d, "ann", "full_outer")
    return durable(both.select("ann", (F.coalesce("n", F.lit(0)) + F.coalesce("d", F.lit(0))).alias("n")), "ann-freq")


def touched_tuples(s: State, delta: DataFrame) -> DataFrame:
    """(tid, items, old, own): known tuples that gain annotations, with those before and those new."""
    given = durable(delta.groupBy("tid").agg(F.collect_set("ann").alias("given")), "given")
    n = given.count()
    old = s.att.join(m.small(given.select("tid"), n), "tid", "left_semi").groupBy("tid").agg(F.collect_set("ann").alias("old"))
    rows = s.txn.join(m.small(given, n), "tid").join(old, "tid", "left").withColumn("old", F.coalesce("old", _none()))
    rows = rows.select("tid", "items", "old", F.array_except("given", "old").alias("own"))
    return durable(rows.where(F.size("own") > 0), "touched")


def clean_delta(s: State, delta: DataFrame) -> DataFrame:
    """New attachments only, on known tuples, once each."""
    return touched_tuples(s, delta).select("tid", F.explode("own").alias("ann"))


def pair_gains(s: State, touched: DataFrame) -> DataFrame:
    """(ann, pattern, g): what each pair of an annotation and a frequent data pattern gains, stored or not."""
    rows = touched.select("tid", F.explode("own").alias("ann"), _none().alias("pattern"), F.col("items").alias("rest"))
    known, found = m.small(s.data.select("pattern")), None
    for _ in range(s.max_len):
        rows = m._grow(rows, ["ann"]).join(known, "pattern", "left_semi")
        found = rows.select("ann", "pattern") if found is None else found.unionByName(rows.select("ann", "pattern"))
    return found.groupBy("ann", "pattern").agg(F.count(F.lit(1)).alias("g"))


def set_gains(s: State, touched: DataFrame, frequent: DataFrame) -> DataFrame:
    """(pattern, g): what each set of two or more frequent annotations gains: tuples that hold it now and did not.

    Covers new annotations on either side of a rule, as a set's rules follow from its count. ``frequent`` is judged after
    the batch, so that annotations which turn frequent together count.
    """
    now = touched.select("tid", "own", F.explode(F.array_union("old", "own")).alias("ann")).join(m.small(frequent.select("ann")), "ann", "left_semi")
    rows = now.groupBy("tid").agg(F.first("own").alias("own"), F.array_sort(F.collect_set("ann")).alias("rest"))
    rows, found = rows.where(F.size("rest") > 1).select("tid", "own", _none().alias("pattern"), "rest"), None
    for k in range(1, s.max_len + 2):
        rows = m._grow(rows, ["own"])
        if k > 1:
            new = rows.where(F.arrays_overlap("pattern", "own")).select("pattern")
            found = new if found is None else found.unionByName(new)
    return found.groupBy("pattern").agg(F.count(F.lit(1)).alias("g"))


def discovered(held: DataFrame, candidates: DataFrame, stored: DataFrame, by: list[str], levels: range, least) -> DataFrame | None:
    """(*by, pattern, n) of candidates that are frequent; level by level, as every smaller pattern of one must be so.

    ``held``: (tid, *by, items) of the tuples to count in; ``least`` filters counts.
    """
    key, found, known = [*by, "pattern"], None, stored.select(*by, "pattern")
    for k in levels:
        c = candidates.where(F.size("pattern") == k).select(*key)
        if k > 1:
            smaller = F.explode(F.transform("pattern", lambda x: F.array_except("pattern", F.array(x))))
            parts = c.select(*by, F.col("pattern").alias("whole"), smaller.alias("pattern")).join(known, key, "left_semi")
            c = parts.groupBy(*by, "whole").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") == k).select(*by, F.col("whole").alias("pattern"))
        c = durable(c, f"candidates-{k}")
        if c.isEmpty():
            break
        new = durable(least(m.count_wanted(held.select(*by, F.col("items").alias("rest")), by, c)), f"discovered-{k}")
        found, known = new if found is None else found.unionByName(new), known.unionByName(new.select(*key))
    return found


def apply_delta(s: State, delta: DataFrame) -> State:
    """Case 3: annotations on known tuples.

    Stored counts gain what the newly annotated tuples T gain. New patterns can only come from T, as their numerator
    must have grown: candidates are what T gains beyond the stored, counted over the tuples that the index names for the
    new annotations that are frequent now.
    """
    touched = touched_tuples(s, delta)
    if touched.isEmpty():
        return s
    d = durable(touched.select("tid", F.explode("own").alias("ann")), "delta")
    freq = update_ann_freq(s.ann_freq, d)
    frequent = durable(_frequent(freq, s.total, s.min_support), "frequent-annotations")
    hot = durable(d.select("ann").distinct().join(m.small(frequent.select("ann")), "ann", "left_semi"), "hot")
    s.indexed()
    tables = appended(s, att=d, index=index_part(touched.select(F.explode("own").alias("ann"), "tid", "items")))
    least = lambda counts: _frequent(counts, s.total, s.min_support)
    grown = lambda stored, gains, key: stored.join(gains, key, "left").select(*key, (F.col("n") + F.coalesce("g", F.lit(0))).alias("n"))

    key = ["ann", "pattern"]
    gains = durable(pair_gains(s, touched), "pair-gains")
    fresh = gains.join(m.small(hot), "ann", "left_semi").join(s.pairs.select(*key), key, "left_anti")
    new = discovered(holders(tables["index"], hot), fresh, s.pairs, ["ann"], range(1, s.max_len + 1), least)
    pairs = grown(s.pairs, gains, key)
    pairs = durable(pairs if new is None else pairs.unionByName(new), "pairs")

    singles = frequent.select(F.array("ann").alias("pattern"), "n")
    gains = durable(set_gains(s, touched, frequent), "set-gains")
    fresh = durable(gains.join(s.sets.select("pattern"), "pattern", "left_anti"), "fresh-sets")
    stored = grown(s.sets.where(F.size("pattern") > 1), gains, ["pattern"]).unionByName(singles)
    new = None
    if not fresh.isEmpty():
        asked = fresh.select(F.explode("pattern").alias("ann")).distinct()
        held = m.annotation_sets(tables["att"].join(m.small(asked), "ann", "left_semi")).where(F.size("anns") > 1).withColumnRenamed("anns", "items")
        new = discovered(held, fresh, stored, [], range(2, s.max_len + 2), least)
    sets = durable(stored if new is None else stored.unionByName(new), "sets")
    return replace(s, ann_freq=freq, pairs=pairs, sets=sets, **tables)


def touched_rows(s: State, delta: DataFrame) -> DataFrame:
    """Work measure: tuples that updating and discovering read, against all tuples."""
    d = clean_delta(s, delta)
    hot = _frequent(update_ann_freq(s.ann_freq, d).join(d.select("ann").distinct(), "ann", "left_semi"), s.total, s.min_support).select("ann")
    holders = s.indexed().select("ann", "tid").unionByName(d.select("ann", "tid")).join(hot, "ann", "left_semi").select("tid").distinct()
    return d.agg(F.countDistinct("tid").alias("updated")).withColumn("discovered", F.lit(holders.count()).cast("long")).withColumn("all_tuples", F.lit(s.total).cast("long"))


KEY = ["kind", "lhs", "rhs"]


def diff_rules(old: DataFrame, new: DataFrame) -> DataFrame:
    """(kind, lhs, rhs, change): kept, invalid or new, with both sets of counts."""
    counts = ["n_both", "n_lhs", "n_rhs", "n_total"]
    o = old.select(*KEY, *[F.col(c).alias(f"old_{c}") for c in counts])
    n = new.select(*KEY, *[F.col(c).alias(f"new_{c}") for c in counts])
    j = o.join(n, KEY, "full_outer")
    return j.withColumn("change", F.when(F.col("old_n_both").isNull(), "new").when(F.col("new_n_both").isNull(), "invalid").otherwise("kept"))


def delta_roles(old: DataFrame, new: DataFrame, delta: DataFrame) -> DataFrame:
    """The diff with each rule's place in the update or discovery steps: by where the new annotations stand in it."""
    anns = m.small(delta.select(F.col("ann").alias("a")).distinct())
    d = durable(diff_rules(old, new), "diff")
    left = d.where("kind = 'a2a'").select(*KEY, F.explode(F.split("lhs", "&")).alias("a")).join(anns, "a", "left_semi").select(*KEY).distinct().withColumn("in_lhs", F.lit(True))
    right = d.select(*KEY, F.col("rhs").alias("a")).join(anns, "a", "left_semi").select(*KEY).withColumn("in_rhs", F.lit(True))
    j = d.join(left, KEY, "left").join(right, KEY, "left")
    verb = F.when(F.col("change") == "new", "new").otherwise("update")
    place = F.when(F.col("kind") == "d2a", "d2a").when(F.coalesce("in_lhs", F.lit(False)), "lhs").when(F.coalesce("in_rhs", F.lit(False)), "rhs").otherwise("none")
    return j.withColumn("step", F.concat_ws("_", verb, place)).drop("in_lhs", "in_rhs")


#: Direction of support and confidence per case and rule kind (u up or same, d down or same, s same, b both).
EFFECTS = [("case1", "d2a", "d", "d"), ("case1", "a2a", "d", "s"), ("case2", "d2a", "b", "b"), ("case2", "a2a", "b", "b"), ("case3", "d2a", "u", "u"), ("case3", "a2a_rhs", "u", "u"), ("case3", "a2a_lhs", "u", "b")]


def check_effects(diff: DataFrame, case: str) -> DataFrame:
    """(case, kind, n_rules, n_violations) of the rules present before and after; ``diff`` may carry ``step``."""
    kind = F.col("kind")
    if "step" in diff.columns:
        kind = F.when(F.col("kind") == "d2a", "d2a").when(F.col("step").endswith("_lhs"), "a2a_lhs").otherwise("a2a_rhs")
    sup = F.signum(F.col("new_n_both") * F.col("old_n_total") - F.col("old_n_both") * F.col("new_n_total")).cast("int")
    conf = F.signum(F.col("new_n_both") * F.col("old_n_lhs") - F.col("old_n_both") * F.col("new_n_lhs")).cast("int")
    want = diff.sparkSession.createDataFrame([e[1:] for e in EFFECTS if e[0] == case], "k string, s string, c string")
    bad = lambda sign, rule: F.when(rule == "d", sign > 0).when(rule == "u", sign < 0).when(rule == "s", sign != 0).otherwise(False)
    j = diff.where("change = 'kept'").withColumn("k", kind).join(F.broadcast(want), "k")
    new = diff.where("change = 'new'").agg(F.count(F.lit(1)).alias("n_violations")).where("n_violations > 0").select(F.lit("any").alias("kind"), F.lit(0).cast("long").alias("n_rules"), "n_violations") if case == "case1" else None
    out = j.groupBy(F.col("k").alias("kind")).agg(F.count(F.lit(1)).alias("n_rules"), F.sum((bad(sup, F.col("s")) | bad(conf, F.col("c"))).cast("long")).alias("n_violations"))
    out = out.unionByName(new) if new is not None else out
    return out.select(F.lit(case).alias("change_case"), "kind", "n_rules", "n_violations")

