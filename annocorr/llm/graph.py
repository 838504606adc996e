"""Connected components of an edge table, by alternating star contractions (no union-find in one place)."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import durable, forget


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): the smallest node reachable, for every node that has an edge.

    Each round links every larger neighbour to its centre's smallest neighbour, then every smaller one; rounds end
    when the edge set stands still, which takes few rounds also on long paths. Minima are combined before the
    shuffle and written, so that the join back can be split where one centre has very many neighbours.
    """
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u > v").distinct()
    e, last = durable(e, "edges"), None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = durable(both.groupBy("u").agg(F.least("u", F.min("v")).alias("m")), "minima")
        large = durable(both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct(), "edges")
        forget(e, low)
        low = durable(large.groupBy("u").agg(F.min("v").alias("m")), "minima")
        small = large.join(low, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("x"))
        e = durable(small.select(F.col("x.v").alias("u"), F.col("x.m").alias("v")).where("u > v").distinct(), "edges")
        forget(large, low)
        now = e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
        if now == last or not now[0]:
            break
        last = now
    stars = e.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
