"""Query key -> (callable, oracle SQL or None)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from condrules.params import PRESETS
from condrules.plans.discover import discover
from condrules.queries import core, surface
from condrules.schema import one_text, text_of
from condrules.sources.workloads import flat12


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Final rules of the twelve-attribute relation."""
    rules = discover(flat12(spark, sf_dir).cache(), PRESETS["smoke"]).rules
    return rules.select(text_of(rules["lhs"]).alias("lhs"), one_text(rules["rhs"]).alias("rhs"), "support", "confidence")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {**core.QUERIES, **surface.QUERIES}


def oracle_sql() -> dict[str, str]:
    return dict(core.ORACLES)
