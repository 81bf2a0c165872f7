"""Checks of rules as column expressions.

With ``n`` rows seen, ``n_x`` of them matching the antecedent and ``n_xy`` the
whole pattern, the consistent, inconsistent and irrelevant counts are ``n_xy``,
``n_x - n_xy`` and ``n - n_x``: all are sums, hence mergeable.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _term(observed: Column, expected: Column) -> Column:
    infinite = F.when(observed == 0, F.lit(0.0)).otherwise(F.lit(float("inf")))
    return F.when(expected == 0, infinite).otherwise((observed - expected) * (observed - expected) / expected)


def chi2_two_way(first: Column, second: Column, share: float) -> Column:
    """Chi-squared of two counts against ``share`` and ``1 - share`` of their sum."""
    total = first + second
    return _term(first, total * F.lit(share)) + _term(second, total * F.lit(1 - share))


def support(rc: Column, rv: Column) -> Column:
    return F.when(rc + rv > 0, rc / (rc + rv))


def inconsistency(ri: Column, rc: Column) -> Column:
    return F.when(ri + rc > 0, ri / (ri + rc))


def support_expr(rc: Column, rv: Column, least: float) -> Column:
    """True where the support meets the bound, null without evidence."""
    return support(rc, rv) >= least


def inconsistency_expr(ri: Column, rc: Column, most: float) -> Column:
    return inconsistency(ri, rc) <= most


def confidence(rc: Column, ri: Column) -> Column:
    return F.when(rc + ri > 0, rc / (rc + ri))


def conviction(conf: Column, p_rhs: Column) -> Column:
    """Null where the confidence is 1: there the measure is infinite."""
    return F.when(conf < 1, (1 - p_rhs) / (1 - conf))


def penalise(counts: Column) -> Column:
    """Inconsistent rows become irrelevant; how many is remembered."""
    return F.struct(
        counts["rc"].alias("rc"),
        F.lit(0).cast("long").alias("ri"),
        (counts["rv"] + counts["ri"]).alias("rv"),
        (counts["penalised"] + counts["ri"]).alias("penalised"),
    )


def removal_score(pair_share: Column, joint_bits: Column) -> Column:
    """Promise of removing a condition: rare with the consequent, uncertain attributes."""
    return (1 - pair_share) * joint_bits


def stability_score(rc: Column, rv: Column, bits: Column) -> Column:
    return support(rc, rv) * bits
