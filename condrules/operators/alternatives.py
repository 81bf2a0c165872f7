"""Other ways to dependencies: plain ones, association rules, tableaux, brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators.stats import attributes, pair_counts, value_counts
from condrules.schema import MISSING, item


def fd_error(rel: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """``n, kept, error``: the least share of rows to remove for ``lhs -> rhs`` to hold."""
    cells = rel.groupBy(*[F.col(f"`{a}`") for a in lhs], F.col(f"`{rhs}`").alias("__y")).agg(F.count(F.lit(1)).alias("c"))
    best = cells.groupBy(*[F.col(f"`{a}`") for a in lhs]).agg(F.sum("c").alias("n"), F.max("c").alias("kept"))
    return best.agg(F.sum("n").alias("n"), F.sum("kept").alias("kept")).select(
        "n", "kept", F.round(1 - F.col("kept") / F.col("n"), 6).alias("error")
    )


def association_rules(rel: DataFrame, min_support: float, min_confidence: float) -> DataFrame:
    """Association rules between conditions, by frequent-pattern growth."""
    from pyspark.ml.fpm import FPGrowth

    items = F.array_compact(F.array(*[F.concat(F.lit(f"{a}="), F.col(f"`{a}`")) for a in attributes(rel)]))
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(rel.select(items.alias("items")))
    return model.associationRules


def association_pairs(rel: DataFrame, min_support: float, min_confidence: float) -> DataFrame:
    """``lhs, rhs, n_x, n_xy`` of rules between two single conditions: one scan."""
    total = rel.count()
    cells = pair_counts(rel).where((F.col("va") != MISSING) & (F.col("vb") != MISSING) & (F.col("n") >= min_support * total))
    text = lambda attr, value: F.concat(attr, F.lit("="), value)
    both = cells.select(text(F.col("a"), F.col("va")).alias("p"), text(F.col("b"), F.col("vb")).alias("q"), "n")
    turned = both.select("p", "q", "n").unionByName(both.select(F.col("q").alias("p"), F.col("p").alias("q"), "n"))
    singles = value_counts(rel).select(text(F.col("attr"), F.col("value")).alias("p"), F.col("n").alias("n_x"))
    joined = turned.join(singles, "p").select(F.col("p").alias("lhs"), F.col("q").alias("rhs"), "n_x", F.col("n").alias("n_xy"))
    return joined.where(F.col("n_xy") >= min_confidence * F.col("n_x"))


def tableau_for_fd(rel: DataFrame, lhs: list[str], rhs: str, min_support: float, min_confidence: float) -> DataFrame:
    """Patterns under which a given dependency holds well enough."""
    total = rel.count()
    keys = [F.col(f"`{a}`") for a in lhs]
    cells = rel.groupBy(*keys, F.col(f"`{rhs}`").alias("y")).agg(F.count(F.lit(1)).alias("c"))
    best = cells.groupBy(*keys).agg(F.sum("c").alias("n_x"), F.max(F.struct("c", "y")).alias("top"))
    out = best.select(*keys, F.col("top.y").alias("rhs_value"), "n_x", F.col("top.c").alias("n_xy"))
    return out.where((F.col("n_xy") >= min_support * total) & (F.col("n_xy") >= min_confidence * F.col("n_x")))


def exhaustive_rules(rel: DataFrame, attrs: list[str], rhs: str, min_support: float = 0.0) -> DataFrame:
    """Every pattern over ``attrs`` with its counts for each value of ``rhs``: brute force."""
    total = rel.count()
    y = F.col(f"`{rhs}`").alias("y")
    cube = rel.select(*[F.col(f"`{a}`") for a in attrs], y).cube(*attrs, "y").agg(
        F.count(F.lit(1)).alias("n"), *[F.grouping(a).alias(f"g_{a}") for a in [*attrs, "y"]]
    )
    keys = [*attrs, *[f"g_{a}" for a in attrs]]
    xy = cube.where("g_y = 0").select(*keys, "y", F.col("n").alias("n_xy"))
    x = cube.where("g_y = 1").select(*keys, F.col("n").alias("n_x"))
    same = [xy[k].eqNullSafe(x[k]) for k in keys]
    joined = xy.join(x, same).select(*[xy[k] for k in keys], "y", "n_x", "n_xy")
    fixed = F.array_compact(F.array(*[F.when(F.col(f"g_{a}") == 0, item(F.lit(a), F.col(a))) for a in attrs]))
    conf = checks.confidence(F.col("n_xy"), F.col("n_x") - F.col("n_xy"))
    return joined.select(fixed.alias("lhs"), item(F.lit(rhs), F.col("y")).alias("rhs"), "n_x", "n_xy", conf.alias("confidence")).where(
        (F.size("lhs") > 0) & (F.col("n_xy") >= min_support * total)
    )
