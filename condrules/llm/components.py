"""Connected components of an edge list by alternating stars.

Each round links every node's larger neighbours to the smallest node around it,
then every node and its smaller neighbours to the smallest of them.  Stars are
left in the end.  Minima are aggregated before the shuffle and joined back, so
the neighbours of a hub are never gathered in one task, and each round is
written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import materialise


def _lowest(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = _lowest(both).select("u", F.least("u", "m").alias("m"))
    return both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = _lowest(down)
    moved = down.join(low, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, tag: str = "components") -> DataFrame:
    """``node, component`` (the smallest node) of all nodes that ``edges (u, v)`` names.

    Self loops and repeated edges are allowed; an empty input gives an empty result.
    """
    now = materialise(edges.select("u", "v").where("u <> v").distinct(), tag)
    seen = None
    while True:
        state = now.agg(
            F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))
        ).first()
        if state == seen or state[0] == 0:
            break
        seen = state
        now = materialise(_small_star(_large_star(now)), tag)
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        roots.select("node", F.col("node").alias("component"))
    )
