"""Registry of queries and the shared inputs that several of them read."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import with_measures
from ..operators import generalize as g
from ..operators import maintenance as mt
from ..operators import mining as m
from ..sources import fixtures as fx
from ..sources.io import durable

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
_made: dict[tuple, object] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


def once(make):
    """One copy per application and input; steps behind it are written, so readers share them."""

    def get(spark: SparkSession, sf_dir: str):
        key = (spark.sparkContext.applicationId, sf_dir, make.__name__)
        if key not in _made:
            _made[key] = make(spark, sf_dir)
        return _made[key]

    return get


@once
def relation(spark, sf_dir):
    return durable(fx.orders9(spark, sf_dir), "orders9")


@once
def att(spark, sf_dir):
    return durable(fx.attachments(spark, sf_dir, relation(spark, sf_dir)), "attachments")


@once
def txn(spark, sf_dir):
    return durable(m.itemize(relation(spark, sf_dir), fx.DATA_COLUMNS), "items")


@once
def comments(spark, sf_dir):
    return durable(fx.comments(relation(spark, sf_dir)), "comments")


@once
def labels(spark, sf_dir):
    c = comments(spark, sf_dir).select("text").distinct()
    return durable(c.select(F.concat(F.lit("com:"), "text").alias("ann"), g.keyword_class(F.col("text")).alias("class")), "labels")


@once
def gatt(spark, sf_dir):
    return durable(g.generalized_attachments(att(spark, sf_dir), labels(spark, sf_dir)), "generalized")


@once
def state(spark, sf_dir):
    return mt.build_state(txn(spark, sf_dir), att(spark, sf_dir), single=True)


@once
def rules(spark, sf_dir):
    """Valid rules (95 %, 0.2 %) with measures, raw annotations."""
    return durable(with_measures(m.mine_rules(txn(spark, sf_dir), att(spark, sf_dir))), "rules")


@once
def grules(spark, sf_dir):
    """The same over raw annotations and classes."""
    return durable(with_measures(g.mine_generalized(txn(spark, sf_dir), att(spark, sf_dir), labels(spark, sf_dir))), "generalized-rules")


#: Held-out batch: the first pub attachments by a modular order.
DELTA = 400
DELTA_SQL = f"delta AS (SELECT tid, ann FROM att WHERE ann LIKE 'pub:%' ORDER BY (tid * 7919) % 10007, tid LIMIT {DELTA}), att0 AS (SELECT a.tid, a.ann FROM att a ANTI JOIN delta d ON a.tid = d.tid AND a.ann = d.ann)"


def held_out_delta(attached: DataFrame, n: int = DELTA) -> DataFrame:
    return attached.where(F.col("ann").startswith("pub:")).orderBy(F.col("tid") * 7919 % 10007, "tid").limit(n)


@once
def delta(spark, sf_dir):
    return durable(held_out_delta(att(spark, sf_dir)), "delta")


@once
def before_delta(spark, sf_dir):
    a = att(spark, sf_dir).join(delta(spark, sf_dir), ["tid", "ann"], "left_anti")
    return mt.build_state(txn(spark, sf_dir), a, single=True)


@once
def after_delta(spark, sf_dir):
    return mt.apply_delta(before_delta(spark, sf_dir), delta(spark, sf_dir))


@once
def delta_diff(spark, sf_dir):
    return durable(mt.delta_roles(before_delta(spark, sf_dir).rules(), after_delta(spark, sf_dir).rules(), delta(spark, sf_dir)), "delta-diff")


def _slices(spark, sf_dir, residue: int):
    t, a = txn(spark, sf_dir), att(spark, sf_dir)
    old = F.col("tid") % 10 != residue
    return t.where(old), a.where(old), t.where(~old), a.where(~old)


@once
def case1(spark, sf_dir):
    """(state before, state after) of bare tuples arriving."""
    t, a, new, _ = _slices(spark, sf_dir, 0)
    s = mt.build_state(t, a, single=True)
    return s, mt.apply_unannotated(s, new)


@once
def case2(spark, sf_dir):
    t, a, new, ann = _slices(spark, sf_dir, 1)
    s = mt.build_state(t, a, single=True)
    return s, mt.apply_annotated(s, new, ann)


@once
def recommendations(spark, sf_dir):
    from ..operators.recommend import recommend_for

    r = interesting_grules(spark, sf_dir).where("kind = 'd2a'")
    return durable(recommend_for(txn(spark, sf_dir), r, gatt(spark, sf_dir)), "recommendations")


@once
def interesting_grules(spark, sf_dir):
    from ..functions.measures import interesting

    return durable(interesting(grules(spark, sf_dir)), "interesting")
