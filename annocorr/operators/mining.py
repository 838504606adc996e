"""Itemising, level-wise mining with early elimination, rule generation, and the tree-based alternative."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import CONFIDENCE, SUPPORT, Fraction, at_least
from ..functions.tally import tally
from ..sources.io import BROADCAST_ROWS, durable, large, small, step


def itemize(relation: DataFrame, columns: list[str], key: str = "tid") -> DataFrame:
    """(tid, items): sorted ``column:value`` strings; null yields no item."""
    items = F.array_compact(F.array(*[F.concat(F.lit(f"{c}:"), F.col(c).cast("string")) for c in columns]))
    return relation.select(F.col(key).alias("tid"), F.array_sort(items).alias("items"))


def item_dictionary(txn: DataFrame) -> DataFrame:
    """(item, n, item_id): most frequent first, ids dense. Sorted by ranges; a row's id is its place in its range and the
    rows of the ranges before (one number for each range)."""
    counts = txn.select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("n"))
    placed = durable(counts.orderBy(F.desc("n"), "item").withColumn("_at", F.monotonically_increasing_id()), "item-places")
    rows, before, offsets = placed.groupBy(F.shiftright("_at", 33).cast("int").alias("_range")).count().collect(), 0, []
    for r in sorted(rows):
        offsets.append((r["_range"], before))
        before += r["count"]
    offset = F.broadcast(txn.sparkSession.createDataFrame(offsets, "_range int, _before int"))
    place = (F.col("_at") - F.shiftleft(F.col("_range").cast("long"), 33)).cast("int")
    return placed.withColumn("_range", F.shiftright("_at", 33).cast("int")).join(offset, "_range").select("item", "n", (F.col("_before") + place + 1).cast("int").alias("item_id"))


def annotation_counts(att: DataFrame) -> DataFrame:
    return att.groupBy("ann").agg(F.count(F.lit(1)).alias("n"))


def _grow(rows: DataFrame, by: list[str]) -> DataFrame:
    """Each row's pattern extended by each later item: (.., pattern, rest)."""
    step = rows.select("tid", *by, "pattern", "rest", F.posexplode("rest").alias("_i", "_x"))
    return step.select("tid", *by, F.concat("pattern", F.array("_x")).alias("pattern"), F.slice("rest", F.col("_i") + 2, F.size("rest")).alias("rest"))


def members_of(rows: DataFrame, by: list[str], patterns: DataFrame, n: int) -> tuple[DataFrame, list[str] | None]:
    """Rows (*by, rest) and the members that count for ``tally``: those that stand in some of ``n`` patterns (of their
    group). Without groups, more members than may be broadcast all count, as joins with the patterns follow."""
    x = patterns.select(*by, F.explode("pattern").alias("x"))
    if by:
        ok = small(x.groupBy(*by).agg(F.collect_set("x").alias("ok")), n)
        return rows.join(ok, by).select(*by, F.array_intersect("rest", "ok").alias("rest")), None
    return rows, [r["x"] for r in x.distinct().collect()] if n <= BROADCAST_ROWS else None


def summed(parts: DataFrame, by: list[str]) -> DataFrame:
    return parts.groupBy(*by, "pattern").agg(F.sum("n").alias("n"))


def _levels(rows: DataFrame, by: list[str], total: int, limit: Fraction, max_len: int, max_candidates: int) -> DataFrame:
    """Frequent patterns of rows (*by, rest) level by level: (.., pattern, n). Only (pattern, count) pairs are shuffled."""
    found, wanted = None, None
    for level in range(1, max_len + 1):
        parts = tally(rows, by, level, wanted)
        if level > 2:
            # A pattern's first members must be frequent together; of one member that holds already.
            start = frequent.select(*by, F.col("pattern").alias("_start"))
            parts = parts.withColumn("_start", F.slice("pattern", 1, level - 1)).join(small(start, n), [*by, "_start"], "left_semi")
        frequent = durable(summed(parts, by).where(at_least(F.col("n"), F.lit(total), limit)), f"level-{level}")
        n = frequent.count()
        if n > max_candidates:
            raise ValueError(f"{n} frequent patterns at level {level}; raise support, max_candidates or lower max_len")
        found = frequent if found is None else found.unionByName(frequent)
        if not n or level == max_len:
            break
        if level == 1:
            # Items infrequent on their own (with this annotation) are in no longer pattern: they leave a row before it is
            # spread.
            rows, wanted = members_of(rows, by, frequent, n)
    return found


def mine_d2a(txn: DataFrame, att: DataFrame, total: int, limit: Fraction = SUPPORT, max_len: int = 2, max_candidates: int = 5_000_000, eliminate: bool = True) -> DataFrame:
    """(ann, pattern, n): data patterns together with one annotation, frequent in all ``total`` tuples.

    Early elimination: a pattern starts from a frequent annotation, so data-only candidates never arise and tuples
    without a frequent annotation are not read past the first join. ``eliminate=False`` is the ablation: data-only
    patterns are mined as well and thrown away.
    """
    freq = annotation_counts(att).where(at_least(F.col("n"), F.lit(total), limit)).select("ann")
    if not eliminate:
        data = frequent_data_patterns(txn, total, limit, max_len)
        both = _levels(durable(txn.join(att, "tid").select("ann", F.col("items").alias("rest")), "annotated"), ["ann"], total, limit, max_len, max_candidates)
        return both.join(data.select("pattern"), "pattern", "left_semi").select("ann", "pattern", "n")
    held = att.join(small(freq), "ann", "left_semi")
    rows = durable(txn.join(held, "tid").select("ann", F.col("items").alias("rest")), "annotated")
    return _levels(rows, ["ann"], total, limit, max_len, max_candidates)


def annotation_sets(att: DataFrame) -> DataFrame:
    """(tid, anns) sorted. A tuple's own annotations are few; the set is bounded by the tuple."""
    return att.groupBy("tid").agg(F.array_sort(F.collect_set("ann")).alias("anns"))


def mine_a2a(att: DataFrame, total: int, limit: Fraction = SUPPORT, max_len: int = 3, max_candidates: int = 5_000_000, related: DataFrame | None = None) -> DataFrame:
    """(pattern, n): frequent annotation sets up to ``max_len``. ``related`` (x, y): pairs that no set may hold."""
    freq = annotation_counts(att).where(at_least(F.col("n"), F.lit(total), limit)).select("ann")
    sets = annotation_sets(att.join(small(freq), "ann", "left_semi"))
    rows = durable(sets.select(F.col("anns").alias("rest")), "annotation-sets")
    found = _levels(rows, [], total, limit, max_len, max_candidates)
    return found if related is None else drop_related(found, related)


def drop_related(patterns: DataFrame, related: DataFrame, extra: str | None = None) -> DataFrame:
    """Patterns without two members of which one is an ancestor of the other."""
    members = F.concat("pattern", F.array(extra)) if extra else F.col("pattern")
    pairs = patterns.withColumn("_m", members).withColumn("x", F.explode("_m")).withColumn("y", F.explode("_m"))
    bad = pairs.join(small(related), ["x", "y"], "left_semi").select(*patterns.columns).distinct()
    return patterns.join(bad, patterns.columns, "left_anti")


def frequent_data_patterns(txn: DataFrame, total: int, limit: Fraction = SUPPORT, max_len: int = 2, max_candidates: int = 5_000_000) -> DataFrame:
    """(pattern, n) of data items alone; kept as state for maintenance."""
    return _levels(txn.select(F.col("items").alias("rest")), [], total, limit, max_len, max_candidates)


def count_wanted(rows: DataFrame, by: list[str], wanted: DataFrame) -> DataFrame:
    """(*by, pattern, n): rows (*by, rest) that hold each wanted pattern (of their group). One pass per length, over the
    members of wanted patterns only."""
    lengths = wanted.groupBy(F.size("pattern").alias("k")).count().collect()  # at most the longest pattern
    n, found = sum(r["count"] for r in lengths), None
    rows, members = members_of(rows, by, wanted, n) if n else (rows, None)
    for k in sorted(r["k"] for r in lengths):
        kept = tally(rows, by, k, members).join(small(wanted.where(F.size("pattern") == k).select(*by, "pattern"), n), [*by, "pattern"], "left_semi")
        found = summed(kept, by) if found is None else found.unionByName(summed(kept, by))
    return wanted.select(*by, "pattern", F.lit(0).cast("long").alias("n")).where("false") if found is None else found


def count_patterns(txn: DataFrame, wanted: DataFrame, items: str = "items") -> DataFrame:
    """(pattern, n): tuples that hold each wanted pattern."""
    return count_wanted(txn.select(F.col(items).alias("rest")), [], durable(wanted.select("pattern").distinct(), "wanted"))


def text(pattern):
    """A pattern as its sorted members joined by &."""
    return F.array_join(pattern, "&")


def rules_d2a(txn: DataFrame, att: DataFrame, patterns: DataFrame, total: int, limit: Fraction = CONFIDENCE) -> DataFrame:
    """Rules data => annotation from (ann, pattern, n); left sides are counted afterwards, survivors only."""
    nl = count_patterns(txn, patterns.select("pattern")).withColumnRenamed("n", "n_lhs")
    r = patterns.withColumnRenamed("n", "n_both").join(nl, "pattern").where(at_least(F.col("n_both"), F.col("n_lhs"), limit))
    r = r.join(annotation_counts(att).withColumnRenamed("n", "n_rhs"), "ann")
    return r.select(F.lit("d2a").alias("kind"), text("pattern").alias("lhs"), F.col("ann").alias("rhs"), "n_both", "n_lhs", "n_rhs", F.lit(total).cast("long").alias("n_total"))


def rules_a2a(patterns: DataFrame, total: int, limit: Fraction = CONFIDENCE) -> DataFrame:
    """Rules annotations => annotation: each member of a frequent set once on the right; all counts are patterns."""
    counts = patterns.select(F.col("pattern").alias("l"), F.col("n").alias("n_lhs"))
    one = patterns.where(F.size("pattern") == 1).select(F.col("pattern")[0].alias("rhs"), F.col("n").alias("n_rhs"))
    split = patterns.where(F.size("pattern") > 1).withColumn("rhs", F.explode("pattern"))
    split = split.withColumn("l", F.array_except("pattern", F.array("rhs"))).withColumnRenamed("n", "n_both")
    r = split.join(counts, "l").join(one, "rhs").where(at_least(F.col("n_both"), F.col("n_lhs"), limit))
    return r.select(F.lit("a2a").alias("kind"), text("l").alias("lhs"), "rhs", "n_both", "n_lhs", "n_rhs", F.lit(total).cast("long").alias("n_total"))


def mine_rules(txn: DataFrame, att: DataFrame, total: int | None = None, min_support: Fraction = SUPPORT, min_confidence: Fraction = CONFIDENCE, max_len: int = 2, related: DataFrame | None = None) -> DataFrame:
    """Both kinds of rules, left sides of at most ``max_len``. ``related``: forbidden pairs (generalized mining)."""
    txn, att = step(txn, "txn"), step(att, "att")
    total = txn.count() if total is None else total
    d2a = rules_d2a(txn, att, mine_d2a(txn, att, total, min_support, max_len), total, min_confidence)
    a2a = rules_a2a(mine_a2a(att, total, min_support, max_len + 1, related=related), total, min_confidence)
    return d2a.unionByName(a2a)


def mine_fptree(txn: DataFrame, att: DataFrame, total: int, min_support: Fraction = SUPPORT, min_confidence: Fraction = CONFIDENCE, max_len: int = 2) -> DataFrame:
    """The tree-based miner: frequent item sets of the library, cut to data patterns with exactly one annotation."""
    from pyspark.ml.fpm import FPGrowth

    freq = annotation_counts(att).where(at_least(F.col("n"), F.lit(total), min_support)).select("ann")
    sets = annotation_sets(att.join(small(freq), "ann", "left_semi"))
    baskets = txn.join(sets, "tid", "left").select(F.concat("items", F.transform(F.coalesce("anns", F.array().cast("array<string>")), lambda a: F.concat(F.lit("@"), a))).alias("items"))
    # Slightly under the limit, then the exact test in integers.
    model = FPGrowth(itemsCol="items", minSupport=max(min_support.num / min_support.den - 1e-9, 0.0), minConfidence=0.0).fit(baskets)
    found = model.freqItemsets.select(F.col("items"), F.col("freq").alias("n")).where(at_least(F.col("n"), F.lit(total), min_support))
    ann = F.filter("items", lambda x: x.startswith("@"))
    both = found.where((F.size(ann) == 1) & (F.size("items").between(2, max_len + 1))).select(F.substring(ann[0], 2, 1_000_000).alias("ann"), F.array_sort(F.filter("items", lambda x: ~x.startswith("@"))).alias("pattern"), "n")
    return rules_d2a(txn, att, durable(both, "fp-patterns"), total, min_confidence)
