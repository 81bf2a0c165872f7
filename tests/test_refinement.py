"""Refinement against the row-at-a-time reference, and its invariants."""

import random

import pytest
from pyspark.sql import functions as F

from condrules.operators import refine, stats
from condrules.params import DiscoveryParams
from condrules.plans import discover as D
from tests.reference import refine as by_rows

PARAMS = DiscoveryParams(
    combo_size=3, min_strength=0.05, min_support=0.1, max_inconsistency=0.1, check_every=40, stability_window=4, stability_threshold=0.05,
    min_conviction=2.0, instantiate="cross", max_overlap=2.0,
)


@pytest.fixture(scope="module")
def rel(spark):
    draw = random.Random(11)
    rows = []
    for i in range(480):
        a = draw.choice("pqr")
        b = {"p": "x", "q": "y", "r": "z"}[a] if draw.random() > 0.15 else draw.choice("xyz")
        c = draw.choice("mn") if a != "p" else "m"
        rows.append((i, a, b, c, draw.choice("uvw")))
    return spark.createDataFrame(rows, "row_id long, a string, b string, c string, d string").cache()


def outcome(rows):
    return {
        (tuple((x["attr"], x["value"]) for x in r["lhs"]), (r["rhs"]["attr"], r["rhs"]["value"])): (
            r["state"], r["counts"]["rc"], r["counts"]["ri"], r["counts"]["rv"], r["rows_seen"],
        )
        for r in rows
    }


@pytest.mark.parametrize("change", [{}, {"stability_threshold": None}, {"top_k": 1}, {"order": "natural"}])
def test_equals_reference(rel, change):
    params = PARAMS.but(**change)
    got = D.discover(rel, params)
    batched = stats.with_batches(rel, params.check_every, params.seed, params.order)
    by_batch: dict[int, list] = {}
    for r in batched.collect():
        by_batch.setdefault(r["batch_no"], []).append(r.asDict())
    want = by_rows([by_batch[b] for b in sorted(by_batch)], got.context.combos, got.context.frequent, params)
    mine = outcome(got.refined.collect())
    # a rule that no row supports is of no use and may be left out where it has nothing to count
    assert {k: v for k, v in mine.items() if v[1]} == {k: v for k, v in want.items() if v[1]}
    assert len(mine) > 5


def test_counters_add_up_and_ids_are_unique(rel):
    rows = D.discover(rel, PARAMS).refined.collect()
    for r in rows:
        assert r["counts"]["rc"] + r["counts"]["ri"] + r["counts"]["rv"] == r["rows_seen"]
    assert len({r["rule_id"] for r in rows}) == len(rows)


def test_waves_and_partitions_change_nothing(spark, rel):
    once = outcome(D.discover(rel, PARAMS).refined.collect())
    for wave in (1, 5):
        assert outcome(D.discover_waves(rel, PARAMS, wave).refined.collect()) == once
    assert outcome(D.discover(rel.repartition(3, "d"), PARAMS).refined.collect()) == once


def test_never_stable_is_no_stability(rel):
    never = outcome(D.discover(rel, PARAMS.but(stability_threshold=-1.0)).refined.collect())
    assert never == outcome(D.discover(rel, PARAMS.but(stability_threshold=None)).refined.collect())


def test_early_stop_reads_fewer_batches(rel):
    easy = PARAMS.but(stability_threshold=10.0, check_every=20)
    waves = D.discover_waves(rel, easy, 2)
    assert waves.context.batches_read < len(waves.context.batches)


@pytest.mark.parametrize("change", [{"use_chi2": False}, {"use_penalty": False}, {"cascade": True}, {"inherit_history": False}, {"instantiate": "observed"}, {"prune_by_strength": False}])
def test_ablations_run(rel, change):
    assert D.discover(rel, PARAMS.but(**change)).refined.count() > 0


def test_stability_rule():
    assert refine.is_stable([1.0] * 10, 10, 0.025)
    assert not refine.is_stable([1.0] * 9, 10, 0.025)
    assert not refine.is_stable([0.0] * 10, 10, 0.025)
    assert not refine.is_stable([1.0] * 9 + [2.0], 10, 0.025)
    assert refine.is_stable([5.0] + [1.0] * 10, 10, 0.025)


def test_chi_edges():
    assert refine.chi2(0, 5, 0.0) == 0.0
    assert refine.chi2(1, 5, 0.0) == float("inf")
    assert refine.chi2(5, 0, 1.0) == 0.0


def test_odd_relations(spark):
    few = spark.createDataFrame([(i, "k", None if i % 2 else "v", "w") for i in range(50)], "row_id long, `a.b` string, b string, c string")
    found = D.discover(few.withColumnRenamed("a.b", "a"), PARAMS.but(min_strength=-1.0, check_every=10))
    for r in found.refined.collect():
        assert all(x["value"] != "∅" for x in r["lhs"])
    empty = few.where(F.lit(False)).withColumnRenamed("a.b", "a")
    assert D.discover(empty, PARAMS).rules.count() == 0
