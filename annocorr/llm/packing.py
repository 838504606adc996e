"""Best-fit packing with conflicts: documents into token bins that keep copies and one source's documents apart.

Pieces (documents, cut where longer than a bin) are dealt by hash to shards of bounded row count; each shard packs
its pieces, longest first, into bins ordered by residual. A bin carries bitmaps of its sources (one per allowed
document of a source, ``source_slots``) and of its duplicate clusters. The search starts at the tightest residual
that fits and goes on to the successor until a bin without conflict is found; else a new bin opens. Only ids, sizes,
source and cluster move, never texts.

Defined cases: null text has 0 tokens and takes a place in no bin (``bin_id`` null); a null source or cluster is a
value of its own; rows that repeat are packed each, and being copies never share a bin.
"""
from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import ascii_lower, durable, n_words


def pack(sizes, sources, clusters, capacity: int, source_slots: int) -> np.ndarray:
    """Bin of each piece, in the order given (longest first for a decreasing fit)."""
    out = np.empty(len(sizes), np.int64)
    open_: list[tuple[int, int]] = []  # (residual, bin), ascending
    masks: list[list[int]] = []  # per bin: clusters, then sources that hold 1, 2, .. places
    seen, twice = set(), {}
    for c in clusters:  # a cluster with one piece here meets no copy and needs no bit
        if c in seen:
            twice.setdefault(c, 1 << len(twice))
        seen.add(c)
    bit = {s: 1 << i for i, s in enumerate(dict.fromkeys(sources))}
    for i, (size, source, cluster) in enumerate(zip(sizes, sources, clusters)):
        s, c = bit[source], twice.get(cluster, 0)
        at = bisect.bisect_left(open_, (size, -1))
        while at < len(open_) and (masks[open_[at][1]][-1] & s or masks[open_[at][1]][0] & c):
            at += 1
        if at < len(open_):
            residual, b = open_.pop(at)
        else:
            residual, b = capacity, len(masks)
            masks.append([0] * (1 + source_slots))
        m = masks[b]
        m[0] |= c
        for k in range(1, source_slots + 1):
            if not m[k] & s:
                m[k] |= s
                break
        if residual > size:
            bisect.insort(open_, (residual - size, b))
        out[i] = b
    return out


def pack_documents(docs: DataFrame, capacity: int = 4096, source_slots: int = 4, cluster: str | None = None, shard_rows: int = 20_000) -> DataFrame:
    """One row per piece: doc_id, source, cluster, piece, start_token, n_tokens, bin_id.

    ``cluster``: a column that names duplicate clusters; by default the text without case and spacing.
    """
    same = F.col(cluster).cast("string") if cluster else F.xxhash64(ascii_lower(F.regexp_replace(F.coalesce("text", F.lit("")), r"[\x20\x09-\x0D]+", " "))).cast("string")
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), same.alias("cluster"), n_words(F.col("text")).alias("_n"))
    slim = durable(slim, "pack-sizes")
    piece = F.explode(F.sequence(F.lit(0), F.greatest(F.ceil(F.col("_n") / capacity) - 1, F.lit(0)).cast("int")))
    pieces = slim.select("*", piece.alias("piece")).select(
        "doc_id", "source", "cluster", "piece", (F.col("piece") * F.lit(capacity).cast("long")).alias("start_token"),
        F.least(F.lit(capacity).cast("long"), F.col("_n") - F.col("piece") * capacity).alias("n_tokens"),
    )
    total = pieces.count()
    shards = max(1, -(-total // shard_rows))

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by([("n_tokens", "descending"), ("doc_id", "ascending"), ("piece", "ascending"), ("cluster", "ascending")])
        n = np.asarray(t.column("n_tokens"))
        k = int((n > 0).sum())
        sources, clusters = t.column("source").to_pylist(), t.column("cluster").to_pylist()
        bins = pack(n[:k].tolist(), sources[:k], clusters[:k], capacity, source_slots) + (t.column("shard")[0].as_py() << 32)
        ids = pa.chunked_array([pa.array(bins, pa.int64()), pa.nulls(t.num_rows - k, pa.int64())])
        return t.drop_columns(["shard"]).append_column("bin_id", ids)

    shard = F.pmod(F.xxhash64(F.lit(23), "doc_id", "piece", "cluster"), F.lit(shards))
    schema = "doc_id long, source string, cluster string, piece int, start_token long, n_tokens long, bin_id long"
    return pieces.withColumn("shard", shard).groupBy("shard").applyInArrow(run, schema)
