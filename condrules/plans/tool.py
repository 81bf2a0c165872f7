"""The tool's flow as one call: load, set parameters, discover, review, deploy."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.functions.symbols import encode_symbols
from condrules.operators.settle import settled
from condrules.params import DiscoveryParams
from condrules.plans import catalog, export
from condrules.plans.discover import discover
from condrules.sources.io import open_relation


def rules_for(
    spark: SparkSession, source: str, key: str, params: DiscoveryParams, accept: Callable[[DataFrame], DataFrame], kind: str = "csv",
    name: str = "relation", dialect: str = "ansi", **options,
) -> tuple[DataFrame, list[str]]:
    """The reviewed catalog, and a statement for each accepted rule.

    ``key`` is the column that numbers the rows; all others become attributes.
    ``accept`` is the review: it takes the catalog and gives the rows to deploy.
    """
    given = open_relation(spark, source, kind, **options)
    rel = settled(encode_symbols(given, keep=[key]).withColumnRenamed(key, "row_id").withColumn("row_id", F.col("row_id").cast("long")))
    proposed = settled(catalog.new_catalog(discover(rel, params).rules))
    chosen = [r["rule_id"] for r in accept(proposed).select("rule_id").limit(export.MOST + 1).collect()]
    reviewed = catalog.decide(proposed, chosen, "accepted")
    return reviewed, export.export_sql(reviewed.where("status = 'accepted'"), name, dialect)
