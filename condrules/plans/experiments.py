"""The accuracy, runtime, pruning and ablation experiments.

``python -m condrules.plans.experiments SF_DIR WORKLOADS RATES [FOLDS [AT_ONCE]]``
runs the main method, the variant without early stop and the level-wise baseline
on held-out folds of the corrupted relations and prints a line for each method and
rate, and the paired tests.  Workloads are joined by ``+``; ``FOLDS`` is how many of
the ten folds are run.
"""

from __future__ import annotations

import sys
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.operators.lattice import lattice_discover
from condrules.operators.settle import settled
from condrules.params import DiscoveryParams, for_rate
from condrules.plans.discover import discover_variants
from condrules.plans.evaluate import FOLD, Methods, cross_validate, cv_summary, paired_t, timed
from condrules.sources import workloads as W

#: Relation and preset of each workload; the wide ones at the size of the experiments.
WORKLOADS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "grants": (lambda spark, d: W.wide41(spark, d, 2916), "grants"),
    "manifest": (lambda spark, d: W.wide102(spark, d, 21182), "manifest"),
    "operations": (W.flat12, "operations"),
    "operations_weak": (W.flat12, "operations_weak"),
}


def max_error(rate: float) -> float:
    """Error the level-wise baseline allows: a rule of two cells is right where both are."""
    return 1 - (1 - rate) ** 2


def variants(params: DiscoveryParams, rate: float) -> dict[str, DiscoveryParams]:
    """The main method with each way to count conviction, and without early stop."""
    return {
        "main": params,
        "main, live counters": params.but(conviction_counts="live"),
        "no early stop": params.but(stability_threshold=None),
    }


def methods(params: DiscoveryParams, rate: float, level: int = 4, lattice: bool = True) -> Methods:
    """All methods of a comparison; the baseline is left out where it refuses the attributes."""

    def run(train: DataFrame) -> dict[str, tuple[DataFrame, int, float]]:
        found = discover_variants(train, variants(params, rate))
        out = {k: (r.rules, r.n_combinations - r.n_kept, r.seconds) for k, r in found.items()}
        if lattice:
            try:
                rules, seconds = timed(
                    lambda: settled(lattice_discover(train, params.min_support, params.min_conviction, max_error(rate), level))
                )
                out["level-wise"] = (rules, 0, seconds)
            except ValueError as refused:
                print(refused, file=sys.stderr)
        return out

    return run


def run(spark: SparkSession, sf_dir: str, workload: str, rates: list[float], folds: int = 10, at_once: int = 4, lattice: bool = True) -> DataFrame:
    """Rows of ``FOLD`` of all methods."""
    make, preset = WORKLOADS[workload]
    rel = settled(make(spark, sf_dir))
    out = []
    for rate in rates:
        out += cross_validate(rel, methods(for_rate(preset, rate), rate, lattice=lattice), rate, used=list(range(folds)), at_once=at_once)
    return spark.createDataFrame(out, FOLD)


def significance(folds: DataFrame, measure: str, a: str = "main", b: str = "level-wise") -> DataFrame:
    """Paired t of a measure between two methods, by rate; missing measures count as 0."""
    side = lambda m, name: folds.where(F.col("method") == m).select("rate", "fold", F.coalesce(measure, F.lit(0.0)).alias(name))
    return paired_t(side(a, "a").join(side(b, "b"), ["rate", "fold"]), "a", "b", ["rate"])


def main(sf_dir: str, names: str = "operations", rates: str = "0.1,0.2,0.3,0.4,0.5", folds: str = "10", at_once: str = "4", lattice: str = "yes") -> None:
    spark = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "12g").config("spark.scheduler.mode", "FAIR").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    for name in names.split("+"):
        for rate in rates.split(","):
            found = settled(run(spark, sf_dir, name, [float(rate)], int(folds), int(at_once), lattice == "yes"))
            for r in cv_summary(found).orderBy("method").collect():
                rules = found.where(F.col("method") == r["method"]).agg(F.avg("n_rules")).first()[0]
                cells = (f"{r[c]:.3f}" if r[c] is not None else "-" for c in ("precision", "recall"))
                print(name, r["rate"], r["method"], *cells, f"{r['seconds']:.1f} s", f"pruned {r['pruned']:.0f}", f"rules {rules:.0f}", f"folds {r['folds']}", sep=" | ", flush=True)
            for measure in ("precision", "recall"):
                for other in ("level-wise", "no early stop"):
                    for r in significance(found, measure, "main", other).collect():
                        print(name, r["rate"], f"{measure}: main - {other}", r["mean"], f"t {r['t']}", f"significant {r['significant']}", sep=" | ", flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:])
