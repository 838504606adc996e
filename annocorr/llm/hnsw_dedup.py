"""Embedding near-dedup: small-world graphs per shard, every query audited, exact cosine, components.

Vectors compare within their label only. Equal vectors fall together first. A label's vectors are dealt to the cell
of the nearest of a few pivots (bounded number, broadcast after a size check), large cells are cut into shards of about
``shard_rows``. Two vectors within angle t of each other differ by at most t in their angle to any pivot, so a query
need only see cells whose pivot is within 2t of its nearest; it asks every shard of those. A shard builds a
hierarchical graph; a query descends, searches with a beam that doubles while its worst member is still within the
threshold, and floods along links within the threshold. Then every query is audited: its products with all vectors of
the shard are counted, block by block, and where the graph found fewer than the count the vectors counted take its
place. So no link is lost, and a link counts at both its ends, whichever shards they are in. The audit is quadratic in
the rows of a task (``shard_rows`` by ``ask_rows``), as matrix products. Links are verified by cosine in double
precision. Tasks return counts and a spanning forest of their links, never all pairs.

Defined cases: null label, null, zero or non-finite vectors link with nothing and stand alone; a null id stands alone
with a null component; vectors of differing lengths do not link; rows that repeat an id share its links.
"""
from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .ann_scan import matrix, usable
from .base import durable
from .graph import components


class Graph:
    """Hierarchical navigable small world over unit vectors, by inner product."""

    def __init__(self, unit: np.ndarray, width: int = 12, build_beam: int = 40, seed: int = 1):
        self.x, self.width = unit, width
        rng = np.random.default_rng(seed)
        level = np.minimum((-np.log(1 - rng.random(len(unit))) / np.log(width)).astype(int), 8)
        self.links: list[list[list[int]]] = [[[] for _ in range(k + 1)] for k in level]
        self.top, self.height = 0, int(level[0]) if len(unit) else 0
        for i in range(1, len(unit)):
            self._insert(i, int(level[i]), build_beam)

    def beam(self, q: np.ndarray, entry: list[int], size: int, level: int) -> list[tuple[float, int]]:
        x, links = self.x, self.links
        seen = set(entry)
        start = [(float(s), i) for s, i in zip(x[entry] @ q, entry)]
        best, todo = start[:], [(-s, i) for s, i in start]
        heapq.heapify(best)
        heapq.heapify(todo)
        while todo:
            s, i = heapq.heappop(todo)
            if len(best) >= size and -s < best[0][0]:
                break
            new = [j for j in links[i][level] if j not in seen]
            if not new:
                continue
            seen.update(new)
            for j, t in zip(new, (x[new] @ q).tolist()):
                if len(best) < size:
                    heapq.heappush(best, (t, j))
                    heapq.heappush(todo, (-t, j))
                elif t > best[0][0]:
                    heapq.heapreplace(best, (t, j))
                    heapq.heappush(todo, (-t, j))
        return best

    def _choose(self, near: list[tuple[float, int]], most: int) -> list[int]:
        """Closest first, those left out that are closer to a chosen one; filled up with the closest left."""
        near = sorted(near, reverse=True)
        ids = [i for _, i in near]
        between = self.x[ids] @ self.x[ids].T
        chosen: list[int] = []
        for a, (s, _) in enumerate(near):
            if len(chosen) < most and not (chosen and between[a, chosen].max() > s):
                chosen.append(a)
        rest = [a for a in range(len(ids)) if a not in set(chosen)]
        return [ids[a] for a in (chosen + rest)[:most]]

    def _insert(self, i: int, level: int, size: int) -> None:
        q, entry = self.x[i], [self.top]
        for k in range(self.height, level, -1):
            entry = [max(self.beam(q, entry, 1, k))[1]]
        for k in range(min(level, self.height), -1, -1):
            near = self.beam(q, entry, size, k)
            most = 2 * self.width if k == 0 else self.width
            self.links[i][k] = self._choose(near, self.width)
            for j in self.links[i][k]:
                own = self.links[j][k]
                own.append(i)
                if len(own) > most + 8:  # prune now and then
                    self.links[j][k] = self._choose(list(zip((self.x[own] @ self.x[j]).tolist(), own)), most)
            entry = [j for _, j in near]
        if level > self.height:
            self.top, self.height = i, level

    def within(self, q: np.ndarray, threshold: float, size: int) -> list[int]:
        """Vectors found with inner product of at least ``threshold``."""
        entry = [self.top]
        for k in range(self.height, 0, -1):
            entry = [max(self.beam(q, entry, 1, k))[1]]
        while True:
            best = self.beam(q, entry, size, 0)
            if len(best) < size or min(best)[0] < threshold or size >= len(self.x):
                break
            size *= 2
        found = {i for s, i in best if s >= threshold}
        todo = list(found)
        while todo:
            new = [j for j in self.links[todo.pop()][0] if j not in found]
            if new:
                good = [j for j, t in zip(new, (self.x[new] @ q).tolist()) if t >= threshold]
                found.update(good)
                todo += good
        return list(found)


def shard_links(own_ids, own, mult, ask_ids, ask, threshold: float, beam: int = 16, block: int = 256):
    """For each query its number of linked vectors in the shard; a forest of the links."""
    slack = threshold - 1e-7
    unit = own / np.sqrt((own * own).sum(1))[:, None]
    q = ask / np.sqrt((ask * ask).sum(1))[:, None]
    graph = Graph(unit)
    parent: dict[int, int] = {}

    def root(i: int) -> int:
        while parent.setdefault(i, i) != i:
            parent[i] = i = parent[parent[i]]
        return i

    count, edges = np.zeros(len(q), np.int64), []
    for i in range(len(q)):
        if i % block == 0:
            near = q[i : i + block] @ unit.T >= slack
            true = near.sum(1)
        got = np.array(graph.within(q[i], slack, beam), int)
        # Products of the two ways may differ in the last bits; all of both are verified.
        if len(got) != true[i % block] or not near[i % block, got].all():
            got = np.union1d(got, np.flatnonzero(near[i % block]))
        if not len(got):
            continue
        # Verified on the given vectors: product over both lengths.
        cos = (own[got] * ask[i]).sum(1) / (np.sqrt((own[got] ** 2).sum(1)) * np.sqrt((ask[i] ** 2).sum()))
        got = got[(cos >= threshold) & (own_ids[got] != ask_ids[i])]
        count[i] = mult[got].sum()
        for j in own_ids[got].tolist():
            a, b = root(int(ask_ids[i])), root(j)
            if a != b:
                parent[max(a, b)] = min(a, b)
                edges.append((int(ask_ids[i]), j))
    return count, edges


def near_duplicates(rows: DataFrame, threshold: float = 0.98, shard_rows: int = 8192, ask_rows: int = 8192, pivots_per_label: int = 64, max_pivots: int = 16_384,
                    id_col: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per row."""
    spark = rows.sparkSession
    given = rows.select(F.col(id_col).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), F.concat_ws("/", F.col(label).cast("string"), F.size(vector).cast("string")).alias("g"), F.col(label).isNotNull().alias("_l"))
    good = given.where(F.col("id").isNotNull() & F.col("_l") & usable("v")).drop("_l")
    good = durable(good.withColumn("h1", F.xxhash64(F.lit(1), "v")).withColumn("h2", F.xxhash64(F.lit(2), "v")), "vectors")
    same = durable(good.groupBy("g", "h1", "h2").agg(F.min("id").alias("rep"), F.countDistinct("id").alias("mult")), "equal-vectors")
    reps = durable(good.join(same, ["g", "h1", "h2"]).where("id = rep").select("g", "id", "mult", "v").dropDuplicates(["g", "id"]), "distinct-vectors")

    per_label = durable(reps.groupBy("g").agg(F.count(F.lit(1)).alias("n")), "label-sizes")
    labels = per_label.count()
    quota = min(pivots_per_label, max_pivots // max(labels, 1))
    centre: dict[str, np.ndarray] = {}
    if quota > 1:
        # A thin slice by hash, then the first of each label; about four times the quota is ranked, whatever the label's size.
        want = F.least(F.lit(quota), F.ceil(F.col("n") / shard_rows))
        slice_ = reps.join(per_label, "g").withColumn("_h", F.pmod(F.xxhash64(F.lit(5), "id"), F.lit(1 << 40)) / float(1 << 40))
        slice_ = slice_.where(F.col("_h") * F.col("n") <= 4 * want + 20)
        picked = slice_.withColumn("_r", F.row_number().over(Window.partitionBy("g").orderBy("_h", "id"))).where(F.col("_r") <= want)
        got = picked.select("g", "v", "_h").toArrow().sort_by([("g", "ascending"), ("_h", "ascending")])  # at most max_pivots rows
        for g, v in zip(got.column("g").to_pylist(), got.column("v").to_pylist()):
            centre.setdefault(g, []).append(v)
        centre = {g: (m := np.array(v)) / np.sqrt((m * m).sum(1))[:, None] for g, v in centre.items()}
    sent = spark.sparkContext.broadcast(centre)
    reach = 2 * np.arccos(min(1.0, threshold)) + 1e-6

    def place(batches):
        for b in batches:
            g, x = b.column("g").to_pylist(), b.column("v")
            cell, near = [], []
            for i in range(b.num_rows):
                c = sent.value.get(g[i])
                if c is None:
                    cell.append(0)
                    near.append([0])
                    continue
                v = np.asarray(x[i].values)
                angle = np.arccos(np.clip(c @ v / np.sqrt(v @ v), -1, 1))
                cell.append(int(angle.argmin()))
                near.append(np.flatnonzero(angle <= angle.min() + reach).tolist())
            yield pa.RecordBatch.from_arrays([b.column("g"), b.column("id"), b.column("mult"), x, pa.array(cell, pa.int32()), pa.array(near, pa.list_(pa.int32()))], ["g", "id", "mult", "v", "cell", "near"])

    placed = durable(reps.mapInArrow(place, "g string, id long, mult long, v array<double>, cell int, near array<int>"), "cells")
    asked = durable(placed.select("g", "id", "v", F.explode("near").alias("cell")), "cell-queries")
    cells = placed.groupBy("g", "cell").agg(F.ceil(F.count(F.lit(1)) / shard_rows).cast("int").alias("_subs"))
    cells = durable(cells.join(asked.groupBy("g", "cell").agg(F.ceil(F.count(F.lit(1)) / ask_rows).cast("int").alias("_asks")), ["g", "cell"]), "shard-counts")
    spread = lambda salt, parts: F.pmod(F.xxhash64(F.lit(salt), "id"), F.col(parts)).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.col(parts) - 1))
    left = placed.join(cells, ["g", "cell"]).select("g", "cell", spread(1, "_subs").alias("sub"), "_asks", "id", "mult", "v").select("g", "cell", "sub", every("_asks").alias("ask"), "id", "mult", "v")
    right = asked.join(cells, ["g", "cell"]).select("g", "cell", spread(2, "_asks").alias("ask"), "_subs", "id", "v").select("g", "cell", every("_subs").alias("sub"), "ask", "id", "v")

    def link(own: pa.Table, ask: pa.Table) -> pa.Table:
        a, b, n = [], [], []
        if own.num_rows and ask.num_rows:
            own, ask = own.sort_by("id"), ask.sort_by("id")
            ids = ask.column("id").to_pylist()
            count, edges = shard_links(np.asarray(own.column("id")), matrix(own.column("v")), np.asarray(own.column("mult")), np.asarray(ask.column("id")), matrix(ask.column("v")), threshold)
            full = np.flatnonzero(count)
            a = [ids[i] for i in full] + [x for x, _ in edges]
            b = [None] * len(full) + [y for _, y in edges]
            n = count[full].tolist() + [0] * len(edges)
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "n": pa.array(n, pa.int64())})

    keys = ("g", "cell", "sub", "ask")
    links = durable(left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(link, "a long, b long, n long"), "vector-links")
    counts = links.groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("_n"))
    comp = components(links.where("b IS NOT NULL").select("a", "b")).select(F.col("node").alias("rep"), "component")
    known = good.select("id", "g", "h1", "h2").join(same, ["g", "h1", "h2"]).select("id", "rep", "mult")
    known = known.join(counts, "rep", "left").join(comp, "rep", "left")
    known = known.groupBy("id").agg(F.max(F.col("mult") - 1 + F.coalesce("_n", F.lit(0))).alias("_k"), F.min(F.coalesce("component", "rep")).alias("_c"))
    out = rows.select(F.col(id_col).cast("long").alias("id")).join(known, "id", "left")
    component = F.coalesce("_c", "id")
    return out.select(F.col("id").alias("vec_id"), F.coalesce("_k", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"))


def digest(rows: DataFrame) -> DataFrame:
    return near_duplicates(rows.select("vec_id", "embedding", "label"))
