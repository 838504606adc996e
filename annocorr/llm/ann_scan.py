"""Nearest neighbours by inner product: inverted lists, rotated column blocks, early abandoning by hypothesis tests.

One extra coordinate turns the largest inner product into the smallest distance. Vectors are dealt to the list of
their nearest centre; a random rotation spreads each vector's length over the dimensions, so that a distance over the
first d of D of them, scaled by D/d, estimates the whole. Within a probed list candidates are read in column blocks and
abandoned once that estimate exceeds (1 + epsilon/sqrt(d)) times the best distance so far; those that stay are ranked by
the exact inner product of the original vectors, in double precision. Centres are fitted on at most ``sample_rows``
vectors (smallest id hash); every vector is indexed. How many lists a query probes comes from an audit: for
``audit_queries`` queries all vectors are compared, and lists are probed until ``recall`` of their true neighbours
is covered.

Short lists share a bin of up to ``block_rows`` vectors, to which a query travels once; bins are cut into blocks of about
``block_rows`` vectors and ``block_queries`` queries, so that a list with a third of all vectors is many tasks. All queries
of a block that probe a list are compared with it together. Defined cases: vectors that are null, empty, zero, of another length than most, or that hold
null or non-finite components take no part; equal scores go to the smaller id; with fewer candidates than ``k`` all
are returned; rows that repeat an id are no candidates of each other. A query row that is repeated is asked once; query
rows of one id with differing vectors are ranked each for itself.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .base import durable

STEP, EPSILON = 16, 2.1
#: Share of pairs below which those that stay are read one by one; pairs that a worker holds at once, and of which it
#: holds both vectors.
FEW, PAIRS, SCORED = 1 / 8, 1 << 19, 1 << 15


def usable(vector: str) -> Column:
    ok = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.col(vector).isNotNull() & F.coalesce(ok & F.exists(vector, lambda x: x != 0), F.lit(False))


def valid_vectors(rows: DataFrame, id_col: str = "vec_id", vector: str = "embedding", extra: tuple[str, ...] = ()) -> DataFrame:
    """(id, v, *extra) of usable vectors of the most common length."""
    good = rows.where(F.col(id_col).isNotNull() & usable(vector)).select(F.col(id_col).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), *extra)
    # Few lengths occur; the table of counts is one row each, and only the first comes here.
    top = good.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return good.where(F.size("v") == (top["d"] if top else 0))


def matrix(column: pa.Array) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return np.asarray(flat.flatten()).reshape(len(flat), -1) if len(flat) else np.zeros((0, 1))


def lift(x: np.ndarray, longest: float) -> np.ndarray:
    """With the coordinate that makes all vectors as long as the longest."""
    return np.column_stack((x, np.sqrt(np.maximum(longest - (x * x).sum(1), 0))))


def centres(x: np.ndarray, n: int, rounds: int = 8, seed: int = 3) -> np.ndarray:
    c = x[np.random.default_rng(seed).choice(len(x), n, replace=False)].copy()
    for _ in range(rounds):
        near = (2 * x @ c.T - (c * c).sum(1)).argmax(1)
        count = np.bincount(near, minlength=n)
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        c[count > 0] = total[count > 0] / count[count > 0, None]
    return c


def scores(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products, each summed in the same order whatever the block."""
    return (x * q).sum(1)


def best_of(place: np.ndarray, value: np.ndarray, k: int, slack: float) -> np.ndarray:
    """Positions, by place, of each place's k smallest values and of what equals the last of them but for ``slack``."""
    order = np.lexsort((value, place))
    first = np.concatenate(([True], place[order][1:] != place[order][:-1]))[: len(order)]
    start = np.flatnonzero(first)
    at = np.cumsum(first) - 1
    last = value[order][np.minimum(start + k, np.append(start[1:], len(order))) - 1]
    return order[value[order] <= last[at] + slack]


def scan(ids, rotated, qid, q_rotated, near, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (query, candidate), as positions, that may be among a query's k nearest of what was read so far.

    All queries of a list go through it together: column block after column block, for all pairs at once as long as many
    are left, then for those that stay. ``near`` has each query's k smallest distances so far and is brought up to date.
    """
    d_all, head = rotated.shape[1], rotated[: 4 * k]
    sums = np.stack([(rotated[:, i : i + STEP] ** 2).sum(1) for i in range(0, d_all, STEP)])
    q_sums = np.stack([(q_rotated[:, i : i + STEP] ** 2).sum(1) for i in range(0, d_all, STEP)])
    slack = 1e-12 * (1 + sums.sum(0).max() + q_sums.sum(0).max())  # what rounding can make of equal distances
    first = np.maximum(q_sums.sum(0)[:, None] + sums.sum(0)[: len(head)] - 2 * q_rotated @ head.T, 0)
    first[ids[: len(head)] == qid[:, None]] = np.inf
    best = np.partition(np.column_stack((near, first)), k - 1, axis=1)[:, k - 1]
    part, pairs = np.zeros((len(qid), len(ids))), None
    for step, at in enumerate(range(0, d_all, STEP)):
        end = min(at + STEP, d_all)
        limit = slack + (best * (1 + EPSILON / np.sqrt(end)) ** 2 * (end / d_all) if end < d_all else best)
        if pairs is None:
            gap = q_rotated[:, at:end] @ rotated[:, at:end].T
            gap *= -2
            gap += sums[step]
            gap += q_sums[step][:, None]
            part += np.maximum(gap, 0, out=gap)
            stay = part <= limit[:, None]
            left = np.count_nonzero(stay)
            if end == d_all or left < FEW * part.size:
                pairs = np.nonzero(stay)
                part = part[pairs]
            elif left < part.size:
                part[~stay] = np.inf
        else:
            gap = rotated[pairs[1], at:end] - q_rotated[pairs[0], at:end]
            part += np.einsum("ij,ij->i", gap, gap)
            stay = part <= limit[pairs[0]]
            pairs, part = (pairs[0][stay], pairs[1][stay]), part[stay]
    other = ids[pairs[1]] != qid[pairs[0]]
    q, c, part = pairs[0][other], pairs[1][other], part[other]
    chosen = best_of(q, part, k, slack)
    q, c, part = q[chosen], c[chosen], part[chosen]
    place = np.arange(len(q)) - np.searchsorted(q, q)
    new = np.full((len(qid), k), np.inf)
    new[q[place < k], place[place < k]] = part[place < k]
    near[:] = np.partition(np.column_stack((near, new)), k - 1, axis=1)[:, :k]
    return q, c


def largest(place: np.ndarray, ids: np.ndarray, s: np.ndarray, k: int, columns: tuple) -> list[np.ndarray]:
    """Columns cut to each place's k largest scores, equal ones by the smaller id."""
    order = np.lexsort((ids, -s, place))
    order = order[np.arange(len(order)) - np.searchsorted(place[order], place[order]) < k]
    return [c[order] for c in columns]


def packed(count: np.ndarray, room: int) -> np.ndarray:
    """Bin of each list: neighbours by number share one up to ``room`` vectors; a longer list has its own."""
    out, at, held = np.zeros(len(count), np.int64), 0, 0
    for i, n in enumerate(count.tolist()):
        if held and held + n > room:
            at, held = at + 1, 0
        out[i], held = at, held + n
    return out


def search(rows: DataFrame, is_query: Column, k: int = 20, recall: float = 0.97, sample_rows: int = 20_000, audit_queries: int = 96, max_lists: int = 1024,
           block_rows: int = 4096, block_queries: int = 1024, id_col: str = "vec_id", vector: str = "embedding", seed: int = 9) -> DataFrame:
    """(query_id, rank, vec_id, score) of every row for which ``is_query`` holds."""
    spark = rows.sparkSession
    out = "query_id long, rank int, vec_id long, score double"
    base = durable(valid_vectors(rows.withColumn("_q", F.coalesce(is_query, F.lit(False))), id_col, vector, ("_q",)), "vectors")
    stats = base.agg(F.count(F.lit(1)).alias("n"), F.max(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)).alias("m")).first()
    if not stats["n"]:
        return spark.createDataFrame([], out)
    n, longest = stats["n"], stats["m"] * (1 + 1e-12)
    sample = base.select("v", "id", F.xxhash64(F.lit(seed), "id").alias("_h")).orderBy("_h", "id").limit(sample_rows).select("v").toArrow()
    fit = lift(matrix(sample.column("v")), longest)
    lists = int(min(max_lists, max(1, round(np.sqrt(n) / 2)), len(fit)))
    c = centres(fit, lists)
    dims = fit.shape[1]
    turn = np.linalg.qr(np.random.default_rng(seed).standard_normal((dims, dims)))[0]
    sent = spark.sparkContext.broadcast((c, (c * c).sum(1), turn))

    # Audit: all vectors against a few queries, in blocks; each block gives its best k a query.
    asked = base.where("_q").select("id", "v", F.xxhash64(F.lit(seed + 1), "id").alias("_h")).orderBy("_h", "id").limit(audit_queries).toArrow()
    if not asked.num_rows:
        return spark.createDataFrame([], out)
    aid, av = np.asarray(asked.column("id")), matrix(asked.column("v"))
    audit = spark.sparkContext.broadcast((aid, av))

    def truth(batches):
        cs, c2, _ = sent.value
        qid, qv = audit.value
        for b in batches:
            ids, x = np.asarray(b.column("id")), matrix(b.column("v"))
            near = (2 * lift(x, longest) @ cs.T - c2).argmax(1)
            for i in range(len(qid)):
                s = np.where(ids == qid[i], -np.inf, scores(x, qv[i]))
                top = np.lexsort((ids, -s))[:k]
                top = top[np.isfinite(s[top])]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(top), i), pa.int32()), pa.array(ids[top], pa.int64()), pa.array(s[top]), pa.array(near[top], pa.int32())], ["q", "id", "s", "list"])

    best = base.select("id", "v").mapInArrow(truth, "q int, id long, s double, list int")
    best = best.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("s"), "id"))).where(F.col("r") <= k).select("q", "list").collect()
    order = np.argsort(-(2 * np.column_stack((av, np.zeros(len(av)))) @ c.T - (c * c).sum(1)), axis=1)
    place = np.argsort(order, axis=1)
    ranks = np.sort([place[r["q"], r["list"]] for r in best])
    probes = int(ranks[min(len(ranks) - 1, int(np.ceil(recall * len(ranks))) - 1)]) + 1 if len(ranks) else lists

    def deal(batches):
        cs, c2, _ = sent.value
        for b in batches:
            near = (2 * lift(matrix(b.column("v")), longest) @ cs.T - c2).argmax(1)
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("v"), b.column("_q"), pa.array(near, pa.int32())], ["id", "v", "_q", "list"])

    dealt = durable(base.mapInArrow(deal, "id long, v array<double>, _q boolean, list int"), "lists")
    count = np.zeros(lists, np.int64)
    for r in dealt.groupBy("list").count().collect():  # at most max_lists rows
        count[r["list"]] = r["count"]
    bin_of = packed(count, block_rows)
    sizes = spark.sparkContext.broadcast((count, bin_of))

    def route(batches):
        cs, c2, _ = sent.value
        have, bins = sizes.value
        for b in batches:
            x = matrix(b.column("v"))
            if not len(x):
                continue
            near = np.argsort(-(2 * np.column_stack((x, np.zeros(len(x)))) @ cs.T - c2), axis=1, kind="stable")
            # Enough lists for k candidates besides the query, whatever the audit says.
            need = (np.cumsum(have[near], axis=1) < 2 * k + 1).sum(1) + 1
            take = np.minimum(np.maximum(probes, need), lists)
            row = np.repeat(np.arange(len(x)), take)
            # Bins follow the numbers of lists, so a row's lists of one bin stand together once sorted.
            flat = np.concatenate([np.sort(near[i, : take[i]]) for i in range(len(x))])
            start = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (bins[flat][1:] != bins[flat][:-1]))))
            own = pa.array(row[start])
            asked = pa.ListArray.from_arrays(pa.array(np.append(start, len(flat)).astype(np.int32)), pa.array(flat.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([b.column("id").take(own), b.column("v").take(own), pa.array(bins[flat[start]].astype(np.int32)), asked], ["id", "v", "bin", "lists"])

    routed = dealt.where("_q").select("id", "v").dropDuplicates().mapInArrow(route, "id long, v array<double>, bin int, lists array<int>")
    asks = np.zeros(bin_of.max() + 1, np.int64)
    routed = durable(routed, "probes")
    for r in routed.groupBy("bin").count().collect():  # at most max_lists rows
        asks[r["bin"]] = r["count"]
    room = np.bincount(bin_of, weights=count)
    blocks = [(i, int(-(-room[i] // block_rows) or 1), int(-(-asks[i] // block_queries) or 1)) for i in range(len(asks))]
    plan = F.broadcast(spark.createDataFrame(blocks, "bin int, _subs int, _asks int"))
    of_list = F.broadcast(spark.createDataFrame([(i, *blocks[b]) for i, b in enumerate(bin_of.tolist())], "list int, bin int, _subs int, _asks int"))
    spread = lambda salt, parts: F.pmod(F.xxhash64(F.lit(salt), "id"), F.col(parts)).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.col(parts) - 1))
    left = dealt.join(of_list, "list").select("bin", spread(1, "_subs").alias("sub"), every("_asks").alias("ask"), "list", "id", "v")
    # One id with several vectors is as many queries.
    routed = routed.withColumn("key", F.xxhash64("v"))
    right = routed.join(plan, "bin").select("bin", every("_subs").alias("sub"), spread(2, "_asks").alias("ask"), "id", "v", "key", "lists")

    def probe(own: pa.Table, asked: pa.Table) -> pa.Table:
        empty = pa.table({"query_id": pa.array([], pa.int64()), "key": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        if not own.num_rows or not asked.num_rows:
            return empty
        turn = sent.value[2]
        ids, x, of = np.asarray(own.column("id")), matrix(own.column("v")), np.asarray(own.column("list"))
        first = np.lexsort((ids, of))
        ids, x, of = ids[first], x[first], of[first]
        rotated = lift(x, longest) @ turn
        qids, q = np.asarray(asked.column("id")), matrix(asked.column("v"))
        q_rotated = np.column_stack((q, np.zeros(len(q)))) @ turn
        wants = asked.column("lists").combine_chunks()
        who, what = np.repeat(np.arange(len(qids)), np.diff(np.asarray(wants.offsets))), np.asarray(wants.flatten())
        near, found = np.full((len(qids), k), np.inf), []
        for i in np.unique(of):
            lo, hi = np.searchsorted(of, [i, i + 1])
            those = who[what == i]
            step = max(PAIRS // (hi - lo), 1)
            for some in (those[at : at + step] for at in range(0, len(those), step)):
                held = near[some]
                r, c = scan(ids[lo:hi], rotated[lo:hi], qids[some], q_rotated[some], held, k)
                near[some] = held
                r, c = some[r], c + lo
                s = np.concatenate([np.zeros(0), *(scores(x[c[at : at + SCORED]], q[r[at : at + SCORED]]) for at in range(0, len(r), SCORED))])
                found.append(largest(r, ids[c], s, k, (r, c, s)))
        if not found:
            return empty
        r, c, s = (np.concatenate([f[i] for f in found]) for i in range(3))
        r, c, s = largest(r, ids[c], s, k, (r, c, s))
        return pa.table({"query_id": pa.array(qids[r]), "key": pa.array(np.asarray(asked.column("key"))[r]), "vec_id": pa.array(ids[c]), "score": pa.array(s)})

    keys = ("bin", "sub", "ask")
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(probe, "query_id long, key long, vec_id long, score double")
    ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id", "key").orderBy(F.desc("score"), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def digest(rows: DataFrame) -> DataFrame:
    return search(rows.select("vec_id", "embedding"), F.col("vec_id") % 20 == 0)
