"""Generalisation: rules that differ in one value become one with a wildcard."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.operators.settle import settled
from condrules.schema import ITEM, WILD, one_text, text_of


def _wild(x):
    return F.struct(x["attr"].alias("attr"), F.lit(WILD).alias("value"), F.lit(True).alias("is_wild"))


def identity(lhs, rhs):
    """Key of a rule with wildcards."""
    return F.sha2(F.concat(text_of(lhs), F.lit("->"), one_text(rhs)), 256)


def generalize_round(rules: DataFrame, allow_rhs_wildcard: bool = True) -> DataFrame:
    """``lhs, rhs, members``: one round of merging, all positions at once.

    Every rule is listed once for each of its constants, with that one masked.
    Two or more rules under one mask are replaced by the masked rule; a rule that
    no mask takes stays.
    """
    base = rules.select("lhs", "rhs", "members").withColumn("__id", identity(F.col("lhs"), F.col("rhs")))
    masked = base.select(
        "__id", "lhs", "rhs", "members", F.posexplode(F.concat("lhs", F.array("rhs"))).alias("at", "x")
    ).where(~F.col("x.is_wild"))
    if not allow_rhs_wildcard:
        masked = masked.where(F.col("at") < F.size("lhs"))
    lhs = F.transform("lhs", lambda x, i: F.when(i == F.col("at"), _wild(x)).otherwise(x)).cast(f"array<{ITEM}>")
    rhs = F.when(F.col("at") == F.size("lhs"), _wild(F.col("rhs"))).otherwise(F.col("rhs")).cast(ITEM)
    masked = masked.select("__id", "members", lhs.alias("new_lhs"), rhs.alias("new_rhs"))
    groups = (
        masked.groupBy("new_lhs", "new_rhs")
        .agg(F.collect_set("__id").alias("ids"), F.flatten(F.collect_list("members")).alias("members"))
        .where(F.size("ids") > 1)
    )
    merged = groups.select(
        F.col("new_lhs").alias("lhs"), F.col("new_rhs").alias("rhs"), F.array_distinct("members").alias("members")
    )
    used = groups.select(F.explode("ids").alias("__id")).distinct()
    rest = base.join(used, "__id", "left_anti").select("lhs", "rhs", "members")
    return merged.unionByName(rest)


def generalize(rules: DataFrame, allow_rhs_wildcard: bool = True, rounds: int = 8, mode: str = "grouped") -> DataFrame:
    """``lhs, rhs, members`` after merging until nothing changes.

    Each round adds a wildcard to what it merges, so there are at most as many
    rounds as attributes in a rule.  ``pairwise`` is the same fixpoint reached
    with consequents kept constant first.
    """
    now = rules.select("lhs", "rhs", F.array("rule_id").alias("members"))
    count = now.count()
    stages = [False, True] if mode == "pairwise" and allow_rhs_wildcard else [allow_rhs_wildcard]
    for with_rhs in stages:
        for _ in range(rounds):
            nxt = settled(generalize_round(now, with_rhs))
            n = nxt.count()
            now, same = nxt, n == count
            count = n
            if same:
                break
    return now

