"""Candidate rules: consequents rotated out of combinations, constants put in."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from condrules.operators.counts import Constants, item_counts
from condrules.operators.stats import BATCH
from condrules.schema import item


def rotate_consequents(kept: DataFrame) -> DataFrame:
    """``rank, lhs_attrs, rhs_attr``: each attribute of a combination in turn."""
    turned = kept.select("rank", "attrs", F.explode("attrs").alias("rhs_attr"))
    return turned.select("rank", F.filter("attrs", lambda a: a != F.col("rhs_attr")).alias("lhs_attrs"), "rhs_attr")


def decompose(rules: DataFrame, rhs: str = "rhs") -> DataFrame:
    """A rule with several consequents as one rule for each."""
    return rules.withColumn(rhs, F.explode(rhs))


def instantiate(templates: DataFrame, frequent: DataFrame, size: int) -> DataFrame:
    """All combinations of frequent constants of each template's attributes.

    One join with the constants, which are broadcast (fewer than
    ``attributes / support`` rows), for each attribute.
    """
    values = frequent.select("attr", "value")
    out = templates
    for i in range(size - 1):
        named = F.broadcast(values.select(F.col("attr").alias(f"a{i}"), F.col("value").alias(f"v{i}")))
        out = out.withColumn(f"a{i}", F.col("lhs_attrs")[i]).join(named, f"a{i}")
    named = F.broadcast(values.select(F.col("attr").alias("rhs_attr"), F.col("value").alias("rhs_value")))
    out = out.join(named, "rhs_attr")
    lhs = F.array(*[item(F.col(f"a{i}"), F.col(f"v{i}")) for i in range(size - 1)])
    return out.select("rank", lhs.alias("lhs"), item(F.col("rhs_attr"), F.col("rhs_value")).alias("rhs"))


def observed(rel: DataFrame, combos: list[tuple[int, list[str]]], frequent: dict[str, list[str]]) -> DataFrame:
    """``rank, lhs, rhs``: only the combinations of frequent constants that some row has.

    One scan: the cells of all combinations, each turned into its rules.
    """
    size = len(combos[0][1])
    constants = Constants(frequent, size)
    found = item_counts(rel.withColumn(BATCH, F.lit(1)), [c for _, c in combos], constants)
    whole = found.where(constants.part(F.col("key"), size - 1) > 0).select("key")
    conditions = constants.described(F.col("key"), size)
    rows = whole.select(conditions.alias("__all")).withColumn("__attrs", F.transform("__all", lambda x: x["attr"]))
    ranks = rel.sparkSession.createDataFrame(combos, "rank long, __attrs array<string>")
    turned = rows.join(F.broadcast(ranks), "__attrs").select("rank", "__all", F.posexplode("__all").alias("at", "rhs"))
    return turned.select("rank", F.filter("__all", lambda x: x["attr"] != F.col("rhs.attr")).alias("lhs"), "rhs")


def order_candidates(candidates: DataFrame) -> DataFrame:
    """``gen_no``: the strongest combination's candidates first."""
    text = lambda c: F.to_json(c)
    order = Window.orderBy("rank", F.col("rhs.attr"), text(F.col("lhs")), F.col("rhs.value"))
    return candidates.withColumn("gen_no", F.row_number().over(order).cast("long"))
