"""Experiments: injected inconsistencies, folds, accuracy, and their summaries."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from condrules.operators.settle import settled
from condrules.operators.stats import ROW, attributes, value_counts
from condrules.schema import MISSING, literal_list

# Two-tailed critical point of Student's t, nine degrees of freedom, p < .01.
T_CRITICAL_9 = 3.2498


def _draw(*parts) -> Column:
    """A number of 32 bits from the md5 of some texts; the same in other engines."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 8), 16, 10).cast("long")


#: Values of all attributes together that may come to the driver and go into a plan.
MOST_VALUES = 200_000


def domains(rel: DataFrame, attrs: list[str] | None = None) -> dict[str, list[str]]:
    """The sorted values of each attribute.

    Attributes are categorical; one with more than ``MOST_VALUES`` values is
    refused, as it has no symbols yet.
    """
    found: dict[str, list[str]] = {}
    rows = value_counts(rel, attrs).where(F.col("value") != MISSING).select("attr", "value").limit(MOST_VALUES + 1).collect()
    if len(rows) > MOST_VALUES:
        raise ValueError("too many different values; make symbols of the attributes first")
    for r in rows:
        found.setdefault(r["attr"], []).append(r["value"])
    return {a: sorted(v) for a, v in found.items()}


def inject_inconsistencies(rel: DataFrame, rate: float, seed: int = 1, attrs: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """The relation with a share of its values replaced, and what was replaced.

    A cell is hit when its hash falls below ``rate``; another hash picks one of
    the other values of its attribute, all alike.  Cells are replaced where they
    stand: nothing is shuffled.
    """
    attrs = attrs or attributes(rel)
    known = domains(rel, attrs)
    id_text = F.col(ROW).cast("string")
    new = {}
    for a in attrs:
        values, clean = known.get(a, []), F.col(f"`{a}`")
        if len(values) < 2:
            continue
        hit = _draw(F.lit(f"{seed}/hit"), id_text, F.lit(a)) < F.lit(int(rate * 2**32))
        # the j-th of the values without the clean one
        j = F.pmod(_draw(F.lit(f"{seed}/new"), id_text, F.lit(a)), F.lit(len(values) - 1)).cast("int")
        listed = literal_list(values)
        other = F.when(F.get(listed, j) < clean, F.get(listed, j)).otherwise(F.get(listed, j + 1))
        new[a] = F.when(hit & clean.isNotNull(), other)
    dirty = rel.select(*[F.coalesce(new[c], F.col(f"`{c}`")).alias(c) if c in new else F.col(f"`{c}`") for c in rel.columns])
    cells = [F.struct(F.lit(a).alias("attr"), F.col(f"`{a}`").alias("clean"), c.alias("dirty")) for a, c in new.items()]
    none = F.array().cast("array<struct<attr:string,clean:string,dirty:string>>")
    truth = rel.select(F.col(ROW).cast("long").alias("row_id"), F.inline(F.array(*cells) if cells else none))
    return dirty, truth.where("dirty is not null")


def with_folds(rel: DataFrame, folds: int = 10, seed: int = 1) -> DataFrame:
    return rel.withColumn("fold", F.pmod(_draw(F.lit(f"{seed}/fold"), F.col(ROW).cast("string")), F.lit(folds)).cast("int"))


def score(violations: DataFrame, truth: DataFrame, unit: str = "cell", rules: DataFrame | None = None) -> DataFrame:
    """``detected, injected, hits, precision, recall`` of detected violations.

    ``cell``: a detected (row, consequent) cell is right if it was replaced.
    ``record``: rows instead of cells.  ``witness``: a detected cell is right if
    any cell that its rule reads was replaced (needs ``rules``).
    """
    if unit == "record":
        found, wrong = violations.select("row_id").distinct(), truth.select("row_id").distinct()
        keys = ["row_id"]
    else:
        found, wrong = violations.select("row_id", "attr").distinct(), truth.select("row_id", "attr").distinct()
        keys = ["row_id", "attr"]
    flagged = wrong.withColumn("bad", F.lit(1))
    both = found.withColumn("seen", F.lit(1)).join(flagged, keys, "full")
    counts = both.agg(
        F.count("seen").alias("detected"), F.count("bad").alias("injected"),
        F.count(F.when(F.col("seen").isNotNull() & F.col("bad").isNotNull(), 1)).alias("hits"),
    )
    right = F.col("hits")
    if unit == "witness":
        reads = rules.select(
            "rule_id", F.explode(F.transform(F.concat("lhs", F.array("rhs")), lambda x: x["attr"])).alias("read")
        )
        seen = violations.select("row_id", "attr", "rule_id").join(reads, "rule_id")
        ok = seen.join(truth.select("row_id", F.col("attr").alias("read")), ["row_id", "read"], "left_semi")
        counts = counts.join(ok.select("row_id", "attr").distinct().agg(F.count(F.lit(1)).alias("witnessed")))
        right = F.col("witnessed")
    return counts.select(
        "detected", "injected", "hits",
        F.round(F.when(F.col("detected") > 0, right / F.col("detected")), 6).alias("precision"),
        F.round(F.when(F.col("injected") > 0, F.col("hits") / F.col("injected")), 6).alias("recall"),
    )


def prune_report(combos: DataFrame, total: int) -> DataFrame:
    """``total, strong, kept, pruned`` numbers of combinations."""
    return combos.agg(
        F.lit(total).cast("long").alias("total"), F.count(F.lit(1)).alias("strong"),
        F.count_if(F.col("decision") == "kept").alias("kept"),
        (F.lit(total) - F.count_if(F.col("decision") == "kept")).cast("long").alias("pruned"),
    )


def majority_folds(rel: DataFrame, methods: list[str], target: str, rate: float, folds: int = 10, seed: int = 1) -> DataFrame:
    """Cross-validation of the plainest methods, all folds in one plan: rows of ``FOLD`` without seconds.

    A method is an attribute.  Each of its values decides the target's value where
    more than half of the other folds' rows with it agree; the rules found so are
    scored by cell on the fold.  ``pruned`` are the pairs of values that gave none.
    """
    dirty, truth = inject_inconsistencies(rel, rate, seed)
    truth = with_folds(truth, folds, seed)
    each = F.array(*[F.struct(F.lit(m).alias("method"), F.col(f"`{m}`").alias("x")) for m in methods])
    rows = with_folds(dirty, folds, seed).select(F.col(ROW).cast("long").alias("row_id"), "fold", F.inline(each), F.col(f"`{target}`").alias("y"))
    rows = rows.where("x is not null")
    own = rows.where("y is not null").groupBy("method", "x", "y", "fold").agg(F.count(F.lit(1)).alias("n"))
    # what the other folds have: all less the fold's own
    whole = Window.partitionBy("method", "x", "y")
    others = own.withColumn("all", F.sum("n").over(whole)).groupBy("method", "x", "y", "all").agg(F.map_from_entries(F.collect_list(F.struct("fold", "n"))).alias("own"))
    left = F.explode(F.sequence(F.lit(0), F.lit(folds - 1))).alias("fold")
    others = others.select("method", "x", "y", "all", "own", left)
    others = others.select("method", "x", "y", "fold", (F.col("all") - F.coalesce(F.try_element_at("own", F.col("fold")), F.lit(0))).alias("n")).where("n > 0")
    decides = 2 * F.col("n") > F.sum("n").over(Window.partitionBy("method", "fold", "x"))
    judged = others.withColumn("rule", decides)
    sizes = judged.groupBy("method", "fold").agg(F.count_if(~F.col("rule")).alias("pruned"), F.count_if("rule").alias("n_rules"))
    rules = judged.where("rule").select("method", "fold", "x", F.col("y").alias("expected"))
    wrong = truth.where(F.col("attr") == target).select("row_id", F.lit(1).alias("bad"))
    found = rows.join(F.broadcast(rules), ["method", "fold", "x"]).where("y is null OR y <> expected").join(wrong, "row_id", "left")
    found = found.groupBy("method", "fold").agg(F.count(F.lit(1)).alias("detected"), F.count("bad").alias("hits"))
    injected = truth.groupBy("fold").agg(F.count(F.lit(1)).alias("injected"))
    out = sizes.join(F.broadcast(found), ["method", "fold"], "left").join(F.broadcast(injected), "fold", "left")
    return out.select(
        "method", F.lit(rate).alias("rate"), "fold", (F.col("hits") / F.col("detected")).alias("precision"),
        (F.coalesce("hits", F.lit(0)) / F.col("injected")).alias("recall"), "pruned", "n_rules",
    )


def timed(action: Callable):
    """What an action returns, and the seconds it took."""
    start = time.perf_counter()
    out = action()
    return out, time.perf_counter() - start


def cv_summary(folds: DataFrame) -> DataFrame:
    """Means over folds by method and rate."""
    return folds.groupBy("method", "rate").agg(
        F.round(F.avg("precision"), 6).alias("precision"), F.round(F.avg("recall"), 6).alias("recall"),
        F.round(F.avg("seconds"), 6).alias("seconds"), F.round(F.avg("pruned"), 6).alias("pruned"),
        F.count(F.lit(1)).alias("folds"),
    )


def paired_t(pairs: DataFrame, a: str, b: str, by: list[str] = ()) -> DataFrame:
    """Paired t statistic of ``a - b``, and whether it is significant; null without just ten pairs."""
    d = F.col(a) - F.col(b)
    stats = pairs.groupBy(*by).agg(F.avg(d).alias("mean"), F.stddev_samp(d).alias("sd"), F.count(d).alias("n"))
    t = F.when(F.col("sd") > 0, F.col("mean") / (F.col("sd") / F.sqrt("n")))
    return stats.select(*by, "n", F.round("mean", 6).alias("mean"), F.round(t, 6).alias("t"), F.when(F.col("n") == 10, F.abs(t) > T_CRITICAL_9).alias("significant"))


#: A method of one training relation: name -> (rules, combinations pruned, seconds).
Methods = Callable[[DataFrame], dict[str, tuple[DataFrame, int, float]]]


def cross_validate(
    rel: DataFrame, methods: Methods, rate: float, folds: int = 10, used: list[int] | None = None, seed: int = 1,
    unit: str = "cell", at_once: int = 4,
) -> list[tuple]:
    """Accuracy and seconds of discovery methods on held-out folds of a corrupted relation.

    ``used`` names the folds that are run (all by default), ``at_once`` how many of
    them side by side.  Returns rows of ``FOLD``.
    """
    from condrules.operators.detect import detect

    dirty, truth = inject_inconsistencies(rel, rate, seed)
    parted, truth = settled(with_folds(dirty, folds, seed)), settled(truth)

    def run(fold: int) -> list[tuple]:
        train = settled(parted.where(F.col("fold") != fold).drop("fold"))
        test = parted.where(F.col("fold") == fold).drop("fold")
        own = truth.join(test.select(F.col(ROW).alias("row_id")), "row_id", "left_semi")
        out = []
        for name, (rules, pruned, seconds) in methods(train).items():
            rules = settled(rules)
            got = score(detect(test, rules), own, unit, rules).first()
            out.append((name, rate, fold, got["precision"], got["recall"], seconds, pruned, rules.count()))
        return out

    with ThreadPoolExecutor(at_once) as pool:
        return [row for rows in pool.map(run, range(folds) if used is None else used) for row in rows]


FOLD = "method string, rate double, fold int, precision double, recall double, seconds double, pruned long, n_rules long"
