"""Discovered rules under review: folders, details, decisions and edits."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.operators.generalize import identity
from condrules.schema import ITEM, one_text, text_of

STATUS = ("proposed", "accepted", "rejected")


def new_catalog(rules: DataFrame) -> DataFrame:
    """Rules with folder (their attributes), status and note."""
    fixed = F.array_join(F.transform("lhs", lambda x: x["attr"]), ",")
    return rules.select(
        "rule_id", "lhs", "rhs", F.concat(fixed, F.lit(" -> "), F.col("rhs.attr")).alias("folder"),
        F.lit("proposed").alias("status"), F.lit(None).cast("string").alias("note"),
    )


def folders(catalog: DataFrame) -> DataFrame:
    """``folder, n_rules, n_accepted`` of groups of rules over the same attributes."""
    return catalog.groupBy("folder").agg(
        F.count(F.lit(1)).alias("n_rules"), F.count_if(F.col("status") == "accepted").alias("n_accepted")
    )


def rules_in(catalog: DataFrame, folder: str) -> DataFrame:
    text = F.concat(text_of(F.col("lhs")), F.lit(" -> "), one_text(F.col("rhs")))
    return catalog.where(F.col("folder") == folder).select("rule_id", text.alias("rule"), "status", "note")


def detail(catalog: DataFrame, rule_id: str) -> DataFrame:
    """The conditions of one rule, a row each."""
    own = catalog.where(F.col("rule_id") == rule_id)
    parts = own.select("rule_id", F.posexplode(F.concat("lhs", F.array("rhs"))).alias("at", "x"), F.size("lhs").alias("n"))
    return parts.select("rule_id", "at", F.when(F.col("at") < F.col("n"), "if").otherwise("then").alias("part"), "x.attr", "x.value", "x.is_wild")


def decide(catalog: DataFrame, rule_ids: list[str], status: str, note: str | None = None) -> DataFrame:
    """Accept or reject rules, as a new version of the catalog."""
    if status not in STATUS:
        raise ValueError(f"status must be one of {STATUS}")
    hit = F.col("rule_id").isin(rule_ids)
    return catalog.withColumn("status", F.when(hit, status).otherwise(F.col("status"))).withColumn(
        "note", F.when(hit & F.lit(note is not None), F.lit(note)).otherwise(F.col("note"))
    )


def _row(lhs: list[tuple[str, str]], rhs: tuple[str, str]):
    as_item = lambda c: {"attr": c[0], "value": c[1], "is_wild": c[1] == "_"}
    return ([as_item(c) for c in sorted(lhs)], as_item(rhs))


def add_rule(catalog: DataFrame, lhs: list[tuple[str, str]], rhs: tuple[str, str], note: str = "added by hand") -> DataFrame:
    """The catalog with one more rule; the value ``_`` is a wildcard."""
    one = catalog.sparkSession.createDataFrame([_row(lhs, rhs)], f"lhs array<{ITEM}>, rhs {ITEM}")
    one = one.withColumn("rule_id", identity(F.col("lhs"), F.col("rhs")))
    return catalog.unionByName(new_catalog(one).withColumn("note", F.lit(note)))


def edit_rule(catalog: DataFrame, rule_id: str, lhs: list[tuple[str, str]], rhs: tuple[str, str]) -> DataFrame:
    """The catalog with one rule replaced by another text of it."""
    return add_rule(catalog.where(F.col("rule_id") != rule_id), lhs, rhs, f"edited from {rule_id[:12]}")
