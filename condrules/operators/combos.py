"""Attribute combinations: listing, strength, and the two prunings.

Their number depends on the attributes only, never on the rows.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from condrules.operators.settle import settled

#: Combinations that ``against="kept"`` may bring to the driver.
MOST_GREEDY = 1_000_000


def list_combinations(spark: SparkSession, attrs: list[str], size: int) -> DataFrame:
    """``x0 .. xk``: all subsets of ``size`` attributes, each in alphabetical order.

    A subset grows by attributes that sort after its last one: range joins of a
    broadcast list.
    """
    names = spark.createDataFrame([(a,) for a in sorted(attrs)], "x string")
    out = names.select(F.col("x").alias("x0"))
    for i in range(1, size):
        nxt = F.broadcast(names.select(F.col("x").alias(f"x{i}")))
        out = out.join(nxt, F.col(f"x{i}") > F.col(f"x{i - 1}"))
    return out


def _edges(size: int) -> list[tuple[int, int]]:
    return list(combinations(range(size), 2))


def score_combinations(combos: DataFrame, strength: DataFrame, size: int) -> DataFrame:
    """``attrs, edges, total, strength``: edge strengths, their sum and mean.

    The strengths, one row per pair of attributes, are broadcast and joined once
    for each edge.
    """
    out, strength = combos, settled(strength.select("a", "b", "mi_bits"))
    for i, j in _edges(size):
        edge = strength.select(
            F.col("a").alias(f"x{i}"), F.col("b").alias(f"x{j}"), F.col("mi_bits").alias(f"e{i}_{j}")
        )
        out = out.join(F.broadcast(edge), [f"x{i}", f"x{j}"])
    edges = [F.col(f"e{i}_{j}") for i, j in _edges(size)]
    total = edges[0]
    for e in edges[1:]:
        total = total + e
    return out.select(
        F.array(*[f"x{i}" for i in range(size)]).alias("attrs"), F.array(*edges).alias("edges"), total.alias("total"),
        F.round(total / len(edges), 12).alias("strength"),
    )


def prune_weak(scored: DataFrame, min_strength: float = 0.5) -> DataFrame:
    return scored.where(F.col("strength") > min_strength)


def rank_combinations(scored: DataFrame) -> DataFrame:
    """Strongest first; of equal ones, by attribute names."""
    order = Window.orderBy(F.desc("strength"), F.array_join("attrs", ","))
    return scored.withColumn("rank", F.row_number().over(order).cast("long"))


def _covered(size: int, omitted: list[tuple[int, ...]]) -> Column:
    """Sum of the edges that lie in a subset which a preceding combination has."""
    terms = F.lit(0.0)
    for k, (i, j) in enumerate(_edges(size)):
        inside = F.lit(False)
        for z, out in enumerate(omitted):
            if i not in out and j not in out:
                inside = inside | F.col(f"o{z}")
        terms = terms + F.when(inside, F.col("edges")[k]).otherwise(0.0)
    return terms


def prune_overlapping(
    ranked: DataFrame, size: int, max_overlap: float = 0.85, difference: int = 1, against: str = "preceding"
) -> DataFrame:
    """``overlap`` and ``decision`` of ranked combinations.

    Combinations that differ by ``difference`` attributes or less share a subset
    of the others.  Each combination is listed under its subsets of that size;
    the least rank of a subset tells whether a preceding combination has it.  So
    the cost grows with the combinations, not with their pairs.
    """
    if against == "kept":
        return _prune_greedily(ranked, size, max_overlap, difference)
    omitted = list(combinations(range(size), difference))
    subsets = F.array(
        *[
            F.struct(F.lit(z).alias("z"), F.array(*[F.col("attrs")[i] for i in range(size) if i not in out]).alias("subset"))
            for z, out in enumerate(omitted)
        ]
    )
    listed = ranked.select("rank", F.inline(subsets))
    earlier = listed.withColumn("first", F.min("rank").over(Window.partitionBy("subset"))).groupBy("rank").agg(
        *[F.max((F.col("z") == z) & (F.col("first") < F.col("rank"))).alias(f"o{z}") for z in range(len(omitted))]
    )
    ratio = F.when(F.col("total") > 0, _covered(size, omitted) / F.col("total")).otherwise(0.0)
    out = ranked.join(earlier, "rank").withColumn("overlap", F.round(ratio, 12))
    pruned = F.col("overlap") > max_overlap
    return out.select(
        "attrs", "edges", "total", "strength", "rank", "overlap", F.when(pruned, "pruned").otherwise("kept").alias("decision")
    )


def _prune_greedily(ranked: DataFrame, size: int, max_overlap: float, difference: int) -> DataFrame:
    """Each combination against those kept before it: one pass in rank order."""
    spark = ranked.sparkSession
    rows = ranked.orderBy("rank").limit(MOST_GREEDY + 1).collect()
    if len(rows) > MOST_GREEDY:
        raise ValueError("too many combinations for a pass in order; raise min_strength")
    kept: set[tuple[str, ...]] = set()
    out = []
    for r in rows:
        covered: set[int] = set()
        for drop in combinations(range(size), difference):
            if tuple(r["attrs"][i] for i in range(size) if i not in drop) in kept:
                covered |= {k for k, e in enumerate(_edges(size)) if not set(e) & set(drop)}
        ratio = round(sum(r["edges"][k] for k in covered) / r["total"], 12) if r["total"] > 0 else 0.0
        decision = "pruned" if ratio > max_overlap else "kept"
        if decision == "kept":
            kept |= {
                tuple(r["attrs"][i] for i in range(size) if i not in d) for d in combinations(range(size), difference)
            }
        out.append((r["attrs"], r["edges"], r["total"], r["strength"], r["rank"], ratio, decision))
    ddl = "attrs array<string>, edges array<double>, total double, strength double, rank long, overlap double, decision string"
    return spark.createDataFrame(out, ddl)


def naive_overlap(combos: list[tuple[tuple[str, ...], float]], strengths: dict, difference: int = 1) -> list[float]:
    """Overlap of each combination with all before it, pair by pair (for tests)."""
    out = []
    for k, (c, _) in enumerate(combos):
        edges = set(combinations(c, 2))
        shared: set = set()
        for other, _ in combos[:k]:
            if len(set(c) - set(other)) <= difference:
                shared |= edges & set(combinations(sorted(set(c) & set(other)), 2))
        total = sum(strengths[e] for e in edges)
        out.append(sum(strengths[e] for e in shared) / total if total > 0 else 0.0)
    return out
