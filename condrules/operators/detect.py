"""Violations of rules, and repairs for them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from condrules.operators.filtering import Template, keyed_rules, laid_out, measure_on, small, target_of, templates
from condrules.operators.settle import settled
from condrules.operators.stats import ROW
from condrules.schema import one_text, text_of

VIOLATION = "row_id long, rule_id string, attr string, observed string, expected string"


def detect(rel: DataFrame, rules: DataFrame) -> DataFrame:
    """``row_id, rule_id, attr, observed, expected`` of every violated rule.

    One scan and one equi join, whatever the templates; the rules are broadcast
    while their number allows it.  Rules with an open consequent compare the rows
    of each antecedent with their majority.
    """
    rules = settled(rules.select("rule_id", "lhs", "rhs"))
    n = rules.count()
    if not n:
        return rel.sparkSession.createDataFrame([], VIOLATION)
    found = None
    for wild, part in ((False, _constant), (True, _variable)):
        own = rules.where(F.col("rhs.is_wild") == wild)
        kinds = templates(own)
        if kinds:
            out = part(rel.withColumn("row_id", F.col(ROW).cast("long")), keyed_rules(own, kinds), kinds, n)
            found = out if found is None else found.unionByName(out)
    return found


def _unlike(rows: DataFrame, kinds: list[Template]) -> DataFrame:
    differs = F.col("observed").isNull() | (F.col("observed") != F.col("expected"))
    return rows.where(differs).select("row_id", "rule_id", target_of(kinds, F.col("template")).alias("attr"), "observed", "expected")


def _constant(rel: DataFrame, keyed: DataFrame, kinds: list[Template], n: int) -> DataFrame:
    named = small(keyed.select("template", "fixed", "rule_id", F.col("rhs.value").alias("expected")), n)
    return _unlike(laid_out(rel, kinds, ["row_id"]).join(named, ["template", "fixed"]), kinds)


def _variable(rel: DataFrame, keyed: DataFrame, kinds: list[Template], n: int) -> DataFrame:
    """Minority values under each antecedent of rules with an open consequent."""
    named = small(keyed.select("template", "fixed", "rule_id"), n)
    rows = laid_out(rel, kinds, ["row_id"]).join(small(named.select("template", "fixed").distinct(), n), ["template", "fixed"], "left_semi")
    group = ["template", "fixed", "opened"]
    counts = rows.where(F.col("observed").isNotNull()).groupBy(*group, "observed").agg(F.count(F.lit(1)).alias("c"))
    best = counts.groupBy(*group).agg(F.max(F.struct("c", F.col("observed").alias("v"))).alias("top"))
    expected = best.select(*group, F.col("top.v").alias("expected"))
    return _unlike(rows.join(expected, group).join(named, ["template", "fixed"]), kinds)


def classify(rel: DataFrame, rules: DataFrame) -> DataFrame:
    """``row_id, rule_id, class`` of the rows that meet an antecedent of a constant rule.

    All other rows are irrelevant to the rule; ``class_counts`` has their number.
    """
    own = settled(rules.where(~F.col("rhs.is_wild")).select("rule_id", "lhs", "rhs"))
    kinds, n = templates(own), own.count()
    joined = laid_out(rel, kinds, [ROW]).join(small(keyed_rules(own, kinds), n), ["template", "fixed"])
    same = F.coalesce(F.col("observed") == F.col("rhs.value"), F.lit(False))
    return joined.select(
        F.col(ROW).cast("long").alias("row_id"), "rule_id", F.when(same, "consistent").otherwise("inconsistent").alias("class")
    )


def class_counts(rel: DataFrame, rules: DataFrame) -> DataFrame:
    """``rule_id, class, n`` for all three classes of rows."""
    n_x, n_xy = F.col("n_x"), F.col("n_xy")
    each = F.array(
        F.struct(F.lit("consistent").alias("class"), n_xy.alias("n")),
        F.struct(F.lit("inconsistent").alias("class"), (n_x - n_xy).alias("n")),
        F.struct(F.lit("irrelevant").alias("class"), (F.col("n") - n_x).alias("n")),
    )
    return measure_on(rel, rules).select("rule_id", F.inline(each))


def suggest_repairs(rel: DataFrame, rules: DataFrame, violations: DataFrame) -> DataFrame:
    """``row_id, attr, observed, suggested, votes, weight``: the value most rules ask for.

    A rule's vote weighs its conviction, an infinite one as much as 1000.
    """
    weight = F.coalesce(F.col("conviction"), F.lit(1000.0)) if "conviction" in rules.columns else F.lit(1.0)
    weighed = violations.join(rules.select("rule_id", weight.alias("w")), "rule_id")
    votes = weighed.groupBy("row_id", "attr", "observed", "expected").agg(
        F.count(F.lit(1)).alias("votes"), F.round(F.sum("w"), 6).alias("weight")
    )
    first = F.row_number().over(Window.partitionBy("row_id", "attr").orderBy(F.desc("weight"), "expected"))
    return votes.withColumn("r", first).where("r = 1").select(
        "row_id", "attr", "observed", F.col("expected").alias("suggested"), "votes", "weight"
    )


def apply_repairs(rel: DataFrame, repairs: DataFrame) -> DataFrame:
    """The relation with suggested values put in: one row of changes for each repaired row."""
    pair = F.struct(F.col("attr").alias("key"), F.col("suggested").alias("value"))
    changes = repairs.groupBy(F.col("row_id").alias("__row")).agg(F.map_from_entries(F.collect_list(pair)).alias("__new"))
    joined = rel.join(changes, rel[ROW] == F.col("__row"), "left")
    named = repairs.select("attr").distinct().collect()
    fixed = {r["attr"] for r in named}
    return joined.select(
        *[F.coalesce(F.col("__new")[c], F.col(f"`{c}`")).alias(c) if c in fixed else F.col(f"`{c}`") for c in rel.columns]
    )


def rule_text(rules: DataFrame) -> DataFrame:
    """``rule_id, rule``: each rule as one line."""
    text = F.concat(text_of(F.col("lhs")), F.lit(" -> "), one_text(F.col("rhs")))
    return rules.select("rule_id", text.alias("rule"))
