"""Discovery from a relation to its rules."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, replace
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators import combos as C
from condrules.operators import filtering, generalize, refine, stats
from condrules.operators.counts import ITEMS, item_counts, patterns_of
from condrules.operators.settle import settled
from condrules.params import DiscoveryParams
from condrules.schema import ITEM

#: Kept combinations that may come to the driver; their number follows the attributes.
MOST_KEPT = 200_000


_DECIDED = (
    "attrs array<string>, edges array<double>, total double, strength double, rank long, overlap double, decision string"
)


@dataclass
class RuleSet:
    """What a discovery found, and what it passed on the way."""

    rules: DataFrame  # final: lhs, rhs, members, measures
    refined: DataFrame  # all rules after refinement, with measures
    combinations: DataFrame  # every strong combination and its decision
    n_combinations: int
    n_kept: int
    context: refine.Context
    seconds: float = 0.0  # of discover_variants: what is shared, and the variant's own


def combinations_of(rel: DataFrame, params: DiscoveryParams, attrs: list[str] | None = None) -> DataFrame:
    """Ranked strong combinations with overlap and decision."""
    attrs = eligible(rel, params) if attrs is None else attrs
    if len(attrs) < params.combo_size:
        return rel.sparkSession.createDataFrame([], _DECIDED)
    return _decided(stats.pair_strength(rel.select(stats.ROW, *[F.col(f"`{a}`") for a in attrs])), attrs, params)


@contextmanager
def _compilable(spark: SparkSession) -> Iterator[None]:
    """Within it, Spark makes no methods larger than the JVM compiles (8000 bytes).

    The stage that builds a relation of very many columns is one such method.
    """
    key = "spark.sql.codegen.hugeMethodLimit"
    before = spark.conf.get(key)
    spark.conf.set(key, min(int(before), 8000))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def combinations_in_one_scan(rel: DataFrame, params: DiscoveryParams) -> DataFrame:
    """``combinations_of`` a relation that is read once, and not written.

    Values, eligible attributes and strengths all follow from the counts of all
    pairs of values; so pairs of attributes that are not eligible are counted too.
    """
    attrs = stats.attributes(rel)
    if len(attrs) < max(2, params.combo_size):
        return combinations_of(rel, params)
    with _compilable(rel.sparkSession):
        both = settled(stats.pair_counts(rel))
    values = settled(stats.values_of_pairs(both, attrs))
    able = sorted(r["attr"] for r in stats.frequent_of(values, params.min_support).select("attr").distinct().collect())
    if len(able) < params.combo_size:
        return rel.sparkSession.createDataFrame([], _DECIDED)
    return _decided(stats.strength_of(values, both), able, params)


def _decided(strength: DataFrame, attrs: list[str], params: DiscoveryParams) -> DataFrame:
    listed = C.list_combinations(strength.sparkSession, attrs, params.combo_size)
    scored = C.score_combinations(listed, strength, params.combo_size)
    if params.prune_by_strength:
        scored = C.prune_weak(scored, params.min_strength)
    ranked = C.rank_combinations(scored)
    most = params.max_overlap if params.prune_by_overlap else float("inf")
    return C.prune_overlapping(ranked, params.combo_size, most, params.difference, params.overlap_against)


def eligible(rel: DataFrame, params: DiscoveryParams) -> list[str]:
    """Attributes with a frequent constant; the others yield no candidate."""
    return sorted(_constants(rel, params))


def _constants(rel: DataFrame, params: DiscoveryParams) -> dict[str, list[str]]:
    """Frequent constants: fewer than ``1 / min_support`` for each attribute."""
    out: dict[str, list[str]] = {}
    for r in stats.frequent_values(rel, params.min_support).select("attr", "value").collect():
        out.setdefault(r["attr"], []).append(r["value"])
    return {a: sorted(v) for a, v in out.items()}


def candidates_in(kept: list[tuple[int, list[str]]], frequent: dict[str, list[str]]) -> int:
    """Number of candidate rules: all combinations of frequent constants."""
    return sum(len(attrs) * prod(len(frequent.get(a, ())) for a in attrs) for _, attrs in kept)


def prepare(rel: DataFrame, params: DiscoveryParams) -> tuple[DataFrame, refine.Context]:
    """Combinations, constants and context of a discovery."""
    frequent = _constants(rel, params)
    combos = settled(combinations_of(rel, params, sorted(frequent)))
    rows = combos.where("decision = 'kept'").orderBy("rank").select("rank", "attrs").limit(MOST_KEPT + 1).collect()
    if len(rows) > MOST_KEPT:
        raise ValueError("too many combinations kept; raise min_strength or lower max_overlap")
    kept = [(r["rank"], list(r["attrs"])) for r in rows]
    context = refine.Context(params, kept, frequent, [], [], {}, {}, params.instantiate == "cross")
    return combos, context


def batches_of(rel: DataFrame, params: DiscoveryParams) -> DataFrame:
    return stats.with_batches(
        rel, params.check_every, params.seed, params.order, dense=params.dense_checks, growth=params.check_growth
    )


def _checkpoints(batched: DataFrame, context: refine.Context) -> None:
    """Rows and entropies at each checkpoint.

    One pass over the rows: values and rows are sums of pairs of values.  What
    comes to the driver is a number for each checkpoint and attribute, or kept
    pair; checkpoints follow the logarithm of the rows.
    """
    kept = [c for _, c in context.combos]
    pairs = sorted({(a, b) for c in kept for a in c for b in c if a < b})
    if not pairs:
        sizes = stats.batch_sizes(batched).orderBy(stats.BATCH).collect()
        context.batches, context.rows_seen = [r[stats.BATCH] for r in sizes], [r["rows_seen"] for r in sizes]
        return
    both = settled(stats.pair_counts(batched, pairs, by_batch=True))
    one = both.where((F.col("a") == pairs[0][0]) & (F.col("b") == pairs[0][1]))
    sizes = settled(stats.sizes_of(one.groupBy(stats.BATCH).agg(F.sum("n").alias("n"))))
    seen = sizes.orderBy(stats.BATCH).collect()
    context.batches, context.rows_seen = [r[stats.BATCH] for r in seen], [r["rows_seen"] for r in seen]
    home: dict[str, tuple[str, str]] = {}
    for a, b in pairs:
        home.setdefault(a, (a, b))
        home.setdefault(b, (a, b))
    side = [
        F.when((F.col("a") == a) & (F.col("b") == b), F.struct(F.lit(x).alias("attr"), F.col("va" if x == a else "vb").alias("value")))
        for x, (a, b) in home.items()
    ]
    values = both.select(stats.BATCH, "n", F.inline(F.array_compact(F.array(*side))))
    values = values.groupBy(stats.BATCH, "attr", "value").agg(F.sum("n").alias("n"))
    context.entropy, context.joint = {}, {}
    for r in stats.prefix_bits(values, ["attr"], ["value"], sizes).orderBy("attr", stats.BATCH).collect():
        context.entropy.setdefault(r["attr"], []).append(r["bits"])
    for r in stats.prefix_bits(both, ["a", "b"], ["va", "vb"], sizes).orderBy("a", "b", stats.BATCH).collect():
        context.joint.setdefault((r["a"], r["b"]), []).append(r["bits"])


def patterns_in(batched: DataFrame, context: refine.Context) -> DataFrame:
    kept = [c for _, c in context.combos]
    return patterns_of(item_counts(batched, kept, context.constants), context.constants, len(kept[0]))


def refined_rules(patterns: DataFrame, context: refine.Context) -> DataFrame:
    """All rules after refinement, in one pass over the counts."""
    return patterns.groupBy("rhs").applyInArrow(refine.grouped_refine(context), refine.REFINED)


def discover(rel: DataFrame, params: DiscoveryParams) -> RuleSet:
    """Rules of a relation ``row_id, attributes ...`` of symbols."""
    n_attrs = len(stats.attributes(rel))
    combos, context = prepare(rel, params)
    batched = batches_of(rel, params)
    _checkpoints(batched, context)
    if not context.combos:
        return _finish(rel, params, combos, context, _nothing(rel), n_attrs)
    refined = settled(refined_rules(patterns_in(batched, context), context))
    return _finish(rel, params, combos, context, refined, n_attrs)


def _nothing(rel: DataFrame) -> DataFrame:
    return rel.sparkSession.createDataFrame([], refine.REFINED)


def discover_variants(rel: DataFrame, variants: dict[str, DiscoveryParams]) -> dict[str, RuleSet]:
    """Discoveries that share all counts: variants that differ in refinement and filters only."""
    first = next(iter(variants.values()))
    shared = ("combo_size", "min_strength", "max_overlap", "difference", "overlap_against", "min_support", "check_every",
              "dense_checks", "check_growth", "prune_by_strength", "prune_by_overlap", "seed", "order")
    for p in variants.values():
        if any(getattr(p, k) != getattr(first, k) for k in shared):
            raise ValueError("variants must have the same combinations, constants and checkpoints")
    start = time.perf_counter()
    n_attrs = len(stats.attributes(rel))
    combos, context = prepare(rel, first)
    batched = batches_of(rel, first)
    _checkpoints(batched, context)
    patterns = settled(patterns_in(batched, context)) if context.combos else None
    shared_seconds = time.perf_counter() - start
    out = {}
    for name, p in variants.items():
        start = time.perf_counter()
        own = replace(context, params=p, cross=p.instantiate == "cross")
        refined = settled(refined_rules(patterns, own)) if context.combos else _nothing(rel)
        out[name] = _finish(rel, p, combos, own, refined, n_attrs)
        out[name].seconds = shared_seconds + time.perf_counter() - start
    return out


def run_metrics(found: RuleSet) -> DataFrame:
    """What a run looked at, in one row.

    ``rows, checkpoints, combinations, pruned, candidates``; rules after
    refinement, how many of them were stable, and the rows that these and all
    rules had seen, on the mean; rules at the end.
    """
    context, stable = found.context, F.col("state") == "STABLE"
    seen = found.refined.agg(
        F.count(F.lit(1)).alias("refined"), F.count(F.when(stable, 1)).alias("stable"),
        F.avg(F.when(stable, F.col("rows_seen"))).alias("rows_until_stable"), F.avg("rows_seen").alias("rows_examined"),
    )
    ended = found.rules.agg(F.count(F.lit(1)).alias("rules"))
    known = [
        (context.rows_seen[-1] if context.rows_seen else 0, "rows"), (len(context.batches), "checkpoints"),
        (found.n_combinations, "combinations"), (found.n_combinations - found.n_kept, "pruned"),
        (candidates_in(context.combos, context.frequent), "candidates"),
    ]
    one = seen.join(ended)  # one row each
    return one.select(*[F.lit(v).cast("long").alias(k) for v, k in known], *seen.columns, "rules")


def _finish(rel, params, combos, context, refined, n_attrs) -> RuleSet:
    from math import comb

    if params.filter_counts == "full":
        full = filtering.measure_on(rel, refined)
        fresh = full.select("rule_id", F.col("n").alias("rows_seen"), "n_x", "n_xy", (F.col("n_y") / F.col("n")).alias("p_rhs"))
        refined = refined.drop("rows_seen", "n_x", "n_xy", "p_rhs").join(fresh, "rule_id")
    measured = filtering.with_measures(refined, params.conviction_counts, params.noise)
    strong = filtering.filter_rules(measured, params.min_support, params.min_conviction)
    single = settled(filtering.drop_subsumed(strong))
    final = settled(generalized(rel, single, params))
    return RuleSet(final, measured, combos, comb(n_attrs, params.combo_size), len(context.combos), context)


def generalized(rel: DataFrame, rules: DataFrame, params: DiscoveryParams) -> DataFrame:
    """Final rules: literal merging, or merging that is kept where it holds on the data."""
    measures = ["support", "confidence", "raw_confidence", "conviction"]
    base = rules.select("rule_id", "lhs", "rhs", *measures)
    if params.generalization == "none":
        return base.select("rule_id", "lhs", "rhs", F.array("rule_id").alias("members"), *measures)
    merged = generalize.generalize(rules, params.allow_rhs_wildcard)
    named = merged.withColumn("rule_id", generalize.identity(F.col("lhs"), F.col("rhs")))
    kept_alone = named.where(F.size("members") == 1)
    new = named.where(F.size("members") > 1)
    if params.generalization == "validated":
        counts = filtering.measure_on(rel, new)
        conf = checks.confidence(F.col("n_xy"), F.col("n_x") - F.col("n_xy"))
        if params.conviction_counts == "adjusted" and params.noise:
            read = F.size(F.filter("lhs", lambda x: ~x["is_wild"])) + 1
            conf = F.least(F.lit(1.0), conf / F.pow(F.lit(1 - params.noise), read))
        p_rhs = F.col("n_y") / F.col("n")
        support = checks.support(F.col("n_xy"), F.col("n") - F.col("n_x"))
        holds = (support >= params.min_support) & (conf >= 1 - params.max_inconsistency)
        holds = holds & ((conf == 1) | (checks.conviction(conf, p_rhs) >= params.min_conviction))
        fixed = F.exists("lhs", lambda x: ~x["is_wild"])
        # an open consequent is met by every row: such a rule is judged by its members
        judged = new.join(counts, "rule_id").where(fixed & (holds | F.col("rhs.is_wild")))
        good = judged.select("rule_id", "lhs", "rhs", "members")
        covered = good.select(F.explode("members").alias("member")).distinct()
        lost = new.select(F.explode("members").alias("member")).distinct().join(covered, "member", "left_anti")
        back = base.join(lost.withColumnRenamed("member", "rule_id"), "rule_id", "left_semi")
        back = back.select("rule_id", "lhs", "rhs", F.array("rule_id").alias("members"))
        new = good.unionByName(back)
    alone = kept_alone.select(F.col("members")[0].alias("rule_id"), "lhs", "rhs", "members")
    final = alone.unionByName(new.select("rule_id", "lhs", "rhs", "members"))
    best = base.select(F.col("rule_id").alias("member"), *measures)
    each = final.withColumn("member", F.explode("members")).join(best, "member")
    return each.groupBy("rule_id").agg(
        F.first("lhs").cast(f"array<{ITEM}>").alias("lhs"), F.first("rhs").alias("rhs"), F.first("members").alias("members"),
        F.sum("support").alias("support"), F.min("confidence").alias("confidence"),
        F.min("raw_confidence").alias("raw_confidence"), F.min("conviction").alias("conviction"),
    )


def discover_waves(rel: DataFrame, params: DiscoveryParams, wave: int = 4, materialise=None) -> RuleSet:
    """Discovery that reads a wave of batches at a time and ends when no rule is open.

    Group states are rows that pass from wave to wave; only the number of open
    rules comes to the driver.  ``materialise`` writes a DataFrame and reads it
    back (``DataFrame.checkpoint`` by default), which also makes a run resumable
    at its last wave.
    """
    keep = materialise or settled
    n_attrs = len(stats.attributes(rel))
    combos, context = prepare(rel, params)
    batched = batches_of(rel, params)
    _checkpoints(batched, context)
    spark = rel.sparkSession
    if not context.combos:
        return _finish(rel, params, combos, context, _nothing(rel), n_attrs)
    states = spark.createDataFrame([], refine.WAVE)
    every = [a for _, a in context.combos]
    items = spark.createDataFrame([], ITEMS)
    for start in range(0, len(context.batches), wave):
        now = _upto(context, start + wave)
        rows = batched.where(F.col(stats.BATCH).isin(now.batches[start:]))
        items = items.unionByName(keep(item_counts(rows, every, context.constants)))
        patterns = patterns_of(items, context.constants, params.combo_size)
        states = keep(
            states.groupBy("rhs").cogroup(patterns.groupBy("rhs")).applyInArrow(refine.grouped_wave(now, start), refine.WAVE)
        )
        context.batches_read = len(now.batches)
        if not states.agg(F.sum("n_active")).first()[0]:
            break
    last = _upto(context, context.batches_read)
    finished = states.groupBy("rhs").cogroup(patterns_of(items, context.constants, params.combo_size).groupBy("rhs"))
    refined = settled(finished.applyInArrow(refine.grouped_finish(last), refine.REFINED))
    return _finish(rel, params, combos, context, refined, n_attrs)


def _upto(context: refine.Context, n: int) -> refine.Context:
    """The context as it is after ``n`` checkpoints."""
    part = slice(0, n)
    return refine.Context(
        context.params, context.combos, context.frequent, context.batches[part], context.rows_seen[part],
        {k: v[part] for k, v in context.entropy.items()}, {k: v[part] for k, v in context.joint.items()}, context.cross,
    )
