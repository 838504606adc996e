"""Mixing sources to target weights: min-cost flow from membership patterns to source quotas, then seeded picks.

Documents are summed by membership pattern (the set of sources that hold them); words of a pattern may flow to any
of its sources. A source's quota is its share of all words by weight, limited to ``repeats`` times its own size, the
excess shared again by weight. Using a pattern's words once costs nothing, a second time more, a third time more
still (convex), so flow repeats as little as the quotas allow. The flow is solved over patterns and sources alone; the
pattern table is checked against ``max_patterns`` before it comes to the driver. Each pattern then takes whole passes
over its documents, and part of a pass by seeded hash order: hash buckets are summed, and rows are ranked only in the
one bucket per pattern where the quota ends, so that no source is ordered in one task.

Defined cases: a null source is a source (last in order); null text has size 0; an empty table gives an empty mix; rows
that repeat are separate documents (equal id and text share one place in the order, hence one fate). Extra columns come
back as given, but for any that bears the name of a result (``RESULTS``), which the result replaces.
"""
from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .base import durable, n_words

BUCKETS = 4096
RESULTS = ("size", "source_size", "target", "taken", "passes")
NO_SOURCE = "\U0010ffff\U0010ffff"


def quotas(sizes: dict[str, int], weights: dict[str, float], repeats: int = 3) -> dict[str, float]:
    """Target of each source: shares by weight, none over ``repeats`` times its size."""
    total, open_, fixed = float(sum(sizes.values())), sorted(sizes), {}
    while open_:
        left, mass = total - sum(fixed.values()), sum(weights[s] for s in open_)
        over = [s for s in open_ if left * weights[s] / mass > repeats * sizes[s]]
        if not over:
            return fixed | {s: left * weights[s] / mass for s in open_}
        fixed |= {s: float(repeats * sizes[s]) for s in over}
        open_ = [s for s in open_ if s not in fixed]
    return fixed


def min_cost_flow(patterns: dict[tuple[str, ...], int], target: dict[str, int], repeats: int = 3) -> dict[tuple[tuple[str, ...], str], int]:
    """Words that each pattern gives to each source. Successive shortest paths; pass r of a pattern costs r*(r+1)/2."""
    keys, sources = sorted(patterns), sorted(target)
    start, end = 0, 1
    at_p = {p: 2 + i for i, p in enumerate(keys)}
    at_s = {s: 2 + len(keys) + i for i, s in enumerate(sources)}
    graph: list[list[int]] = [[] for _ in range(2 + len(keys) + len(sources))]
    arcs: list[list[int]] = []  # to, capacity, cost

    def arc(u: int, v: int, cap: int, cost: int) -> int:
        graph[u].append(len(arcs))
        arcs.append([v, cap, cost])
        graph[v].append(len(arcs))
        arcs.append([u, 0, -cost])
        return len(arcs) - 2

    for p in keys:
        for r in range(repeats):
            arc(start, at_p[p], patterns[p], r * (r + 1) // 2)
    route = {(p, s): arc(at_p[p], at_s[s], repeats * patterns[p], 0) for p in keys for s in p if s in target}
    for s in sources:
        arc(at_s[s], end, target[s], 0)
    height = [0] * len(graph)
    while True:
        dist, via, heap = [None] * len(graph), [0] * len(graph), [(0, start)]
        dist[start] = 0
        done = set()
        while heap:
            d, u = heapq.heappop(heap)
            if u in done:
                continue
            done.add(u)
            for k in graph[u]:
                v, cap, cost = arcs[k]
                if cap > 0 and (dist[v] is None or d + cost + height[u] - height[v] < dist[v]):
                    dist[v], via[v] = d + cost + height[u] - height[v], k
                    heapq.heappush(heap, (dist[v], v))
        if dist[end] is None:
            return {key: arcs[k ^ 1][1] for key, k in route.items() if arcs[k ^ 1][1]}
        for v, d in enumerate(dist):
            height[v] += d if d is not None else max(x for x in dist if x is not None)
        push, v = None, end
        while v != start:
            push = arcs[via[v]][1] if push is None else min(push, arcs[via[v]][1])
            v = arcs[via[v] ^ 1][0]
        v = end
        while v != start:
            arcs[via[v]][1] -= push
            arcs[via[v] ^ 1][1] += push
            v = arcs[via[v] ^ 1][0]


def mix(docs: DataFrame, pattern: str | None = None, weights: dict[str, float] | None = None, repeats: int = 3, seed: int = 11, max_patterns: int = 100_000) -> DataFrame:
    """``docs`` plus size, source_size, target and taken. ``pattern``: an array column of sources; else ``source``."""
    spark = docs.sparkSession
    members = F.col(pattern) if pattern else F.array("source")
    members = F.array_sort(F.array_distinct(F.transform(members, lambda s: F.coalesce(s, F.lit(NO_SOURCE)))))
    order = F.xxhash64(F.lit(seed), "doc_id", F.xxhash64("text"))
    given = [c for c in docs.columns if c.lower() not in RESULTS]
    rows = docs.select(F.struct(*given).alias("row"), n_words(F.col("text")).alias("size"), members.alias("_p"), order.alias("_h"))
    rows = rows.withColumn("_b", F.pmod(F.shiftrightunsigned("_h", 20), F.lit(BUCKETS)).cast("int"))
    slim = durable(rows.select("_p", "_b", "_h", "size"), "mix-sizes")
    by_bucket = durable(slim.groupBy("_p", "_b").agg(F.sum("size").alias("w"), F.count(F.lit(1)).alias("n")), "mix-buckets")
    by_pattern = durable(by_bucket.groupBy("_p").agg(F.sum("w").alias("w")), "mix-patterns")
    if (n := by_pattern.count()) > max_patterns:
        raise ValueError(f"{n} membership patterns exceed max_patterns={max_patterns}; merge sources first")
    patterns = {tuple(r["_p"]): r["w"] for r in by_pattern.collect()}
    own: dict[str, int] = {}
    for p, w in patterns.items():
        for s in p:
            own[s] = own.get(s, 0) + w
    names = sorted(own, key=lambda s: tuple(map(ord, s)))
    weight = weights or {s: float(i % 3 + 1) for i, s in enumerate(names)}
    total = sum(patterns.values())
    # Words of a pattern count once in what is shared, whatever number of sources holds them.
    target = quotas(own, weight, repeats)
    if (excess := sum(target.values()) - total) > 1e-6 * max(total, 1):
        target = {s: t * total / (total + excess) for s, t in target.items()}
    flow = min_cost_flow(patterns, {s: round(t) for s, t in target.items()}, repeats)
    used: dict[tuple[str, ...], int] = {}
    for (p, _), w in flow.items():
        used[p] = used.get(p, 0) + w
    # Per pattern: whole passes and the words of a part of one.
    plan = [(list(p), int(used.get(p, 0) // w) if w else 0, int(used.get(p, 0) % w) if w else 0, int(sum(own[s] for s in p)), float(sum(target[s] for s in p))) for p, w in patterns.items()]
    plan = spark.createDataFrame(plan, "_p array<string>, _passes long, _part long, source_size long, target double")
    # The bucket where the part ends, then the row in it; all rows before are taken whole.
    upto = Window.partitionBy("_p").orderBy("_b")
    edge = by_bucket.join(F.broadcast(plan.select("_p", "_part")), "_p").withColumn("_before", F.sum("w").over(upto) - F.col("w"))
    edge = durable(edge.where("_part > 0 AND _before < _part AND _before + w >= _part").select("_p", F.col("_b").alias("_eb"), (F.col("_part") - F.col("_before")).alias("_rest")), "mix-edges")
    inside = slim.join(F.broadcast(edge), (slim["_p"] == edge["_p"]) & (slim["_b"] == edge["_eb"])).select(slim["_p"], "_h", "size", "_rest")
    same = inside.groupBy("_p", "_h", "_rest").agg(F.sum("size").alias("w"))
    ranked = same.withColumn("_sum", F.sum("w").over(Window.partitionBy("_p").orderBy("_h")))
    last = ranked.where(F.col("_sum") <= F.col("_rest")).groupBy("_p").agg(F.max("_h").alias("_eh"), F.max("_sum").alias("_in"))
    ends = durable(edge.join(last, "_p", "left").withColumn("_short", F.col("_rest") - F.coalesce("_in", F.lit(0))).drop("_rest", "_in"), "mix-ends")
    # What is still missing is met by documents left, the largest that fits first and one of a size; or by the one whose
    # size comes nearest, where that is nearer. At most as many sizes are listed as words are missing.
    in_part = (F.col("_b") < F.col("_eb")) | ((F.col("_b") == F.col("_eb")) & F.coalesce(F.col("_h") <= F.col("_eh"), F.lit(False)))
    left = slim.join(F.broadcast(ends), "_p").where(~in_part & (F.abs(F.col("size") - F.col("_short")) < F.col("_short")))
    sizes = left.groupBy("_p", "_short", "size").agg(F.min("_h").alias("h"))
    fits = F.collect_list(F.when(F.col("size") <= F.col("_short"), F.struct("size", "h")))
    filled = sizes.groupBy("_p", "_short").agg(F.min(F.struct(F.abs(F.col("size") - F.col("_short")).alias("d"), "h")).alias("x"), F.sort_array(fits, False).alias("all"))
    add = lambda u, c: F.when(c["size"] <= u["rest"], F.struct((u["rest"] - c["size"]).alias("rest"), F.concat(u["h"], F.array(c["h"])).alias("h"))).otherwise(u)
    filled = filled.withColumn("y", F.aggregate("all", F.struct(F.col("_short").alias("rest"), F.array().cast("array<long>").alias("h")), add))
    filled = filled.select("_p", F.when(F.col("y.rest") <= F.col("x.d"), F.col("y.h")).otherwise(F.array("x.h")).alias("_nh"))
    # One row per pattern, as many as max_patterns allows.
    fate = durable(plan.join(ends, "_p", "left").join(filled, "_p", "left"), "mix-plan")
    in_part = F.coalesce(in_part, F.lit(False)) | F.coalesce(F.array_contains("_nh", F.col("_h")), F.lit(False))
    out = rows.join(F.broadcast(fate), "_p")
    taken = F.col("size") * (F.col("_passes") + F.when(in_part, 1).otherwise(0))
    return out.select("row.*", "size", "source_size", "target", taken.alias("taken"), (F.col("_passes") + F.when(in_part, 1).otherwise(0)).cast("int").alias("passes"))


def digest(docs: DataFrame) -> DataFrame:
    return mix(docs.select("doc_id", "text", "source")).select("doc_id", "size", "source_size", "target", "taken")
