"""Rule measures from four integer counts; thresholds are fractions compared in integers."""
from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Fraction(NamedTuple):
    num: int
    den: int


SUPPORT, CONFIDENCE = Fraction(2, 1000), Fraction(95, 100)


def at_least(part: Column, whole: Column, limit: Fraction) -> Column:
    """part/whole >= limit without division."""
    return part * F.lit(limit.den) >= whole * F.lit(limit.num)


def support(nb: Column, n: Column) -> Column:
    return F.try_divide(nb, n)


def confidence(nb: Column, nl: Column) -> Column:
    return F.try_divide(nb, nl)


def lift(nb: Column, nl: Column, nr: Column, n: Column) -> Column:
    return F.try_divide(nb.cast("double") * n, nl.cast("double") * nr)


def conviction(nb: Column, nl: Column, nr: Column, n: Column) -> Column:
    """Null where the rule has no exception (infinite)."""
    return F.when(nb < nl, F.try_divide((n - nr).cast("double") * nl, n.cast("double") * (nl - nb)))


def with_measures(rules: DataFrame) -> DataFrame:
    """Adds rule_id, lhs_len, the four measures and is_exact to (kind, lhs, rhs, four counts)."""
    nb, nl, nr, n = (F.col(c) for c in ("n_both", "n_lhs", "n_rhs", "n_total"))
    return rules.select(
        F.sha2(F.concat_ws("|", "kind", "lhs", "rhs"), 256).alias("rule_id"), "kind", "lhs", F.size(F.split("lhs", "&")).alias("lhs_len"), "rhs", "n_both", "n_lhs", "n_rhs", "n_total",
        F.round(support(nb, n), 6).alias("support"), F.round(confidence(nb, nl), 6).alias("confidence"), F.round(lift(nb, nl, nr, n), 6).alias("lift"),
        F.round(conviction(nb, nl, nr, n), 6).alias("conviction"), (nb == nl).alias("is_exact"),
    )


def interesting(rules: DataFrame, min_lift: int = 5, min_conviction: int = 5) -> DataFrame:
    """Rules whose lift and conviction reach the limits; an exact rule has infinite conviction."""
    nb, nl, nr, n = (F.col(c) for c in ("n_both", "n_lhs", "n_rhs", "n_total"))
    lifted = nb * n >= nl * nr * F.lit(min_lift)
    convinced = (nb == nl) | ((n - nr) * nl >= n * (nl - nb) * F.lit(min_conviction))
    return rules.where(lifted & convinced)


MEASURES_SQL = """sha256(kind || '|' || lhs || '|' || rhs) AS rule_id, kind, lhs, len(string_split(lhs, '&'))::INT AS lhs_len, rhs, n_both, n_lhs, n_rhs, n_total,
  round(n_both / n_total, 6) AS support, round(n_both / n_lhs, 6) AS confidence, round(n_both::DOUBLE * n_total / (n_lhs::DOUBLE * n_rhs), 6) AS lift,
  CASE WHEN n_both < n_lhs THEN round((n_total - n_rhs)::DOUBLE * n_lhs / (n_total::DOUBLE * (n_lhs - n_both)), 6) END AS conviction, n_both = n_lhs AS is_exact"""
INTERESTING_SQL = "n_both * n_total >= n_lhs * n_rhs * 5 AND (n_both = n_lhs OR (n_total - n_rhs) * n_lhs >= n_total * (n_lhs - n_both) * 5)"
