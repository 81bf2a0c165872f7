"""Figures of the worked example, recomputed on its eight rows."""

import pytest
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators import candidates, combos, filtering, generalize, refine, stats
from condrules.operators.detect import detect
from condrules.params import PRESETS
from condrules.schema import ITEM, text_of
from condrules.sources.workloads import worked_example


def rule(spark, *rules):
    rows = [
        (
            str(i),
            [{"attr": a, "value": v, "is_wild": v == "_"} for a, v in sorted(lhs.items())],
            {"attr": rhs[0], "value": rhs[1], "is_wild": rhs[1] == "_"},
        )
        for i, (lhs, rhs) in enumerate(rules)
    ]
    return spark.createDataFrame(rows, f"rule_id string, lhs array<{ITEM}>, rhs {ITEM}")


@pytest.fixture(scope="module")
def rel(spark):
    return worked_example(spark).cache()


@pytest.fixture(scope="module")
def strength(rel):
    return {(r["a"], r["b"]): r["mi_bits"] for r in stats.pair_strength(rel).collect()}


def test_strengths_are_bits(strength):
    want = {
        ("category", "city"): 1.1556, ("agency", "category"): 1.2169, ("agency_code", "category"): 1.2169,
        ("agency", "city"): 0.8113, ("agency_code", "city"): 0.8113, ("agency", "agency_code"): 1.5613,
    }
    for pair, bits in want.items():
        assert strength[pair] == pytest.approx(bits, abs=1e-4)
    assert sum(strength[p] for p in want) / 6 == pytest.approx(1.1289, abs=1e-4)


def test_combinations(spark, rel):
    scored = combos.score_combinations(combos.list_combinations(spark, stats.attributes(rel), 4), stats.pair_strength(rel), 4)
    strong = combos.rank_combinations(combos.prune_weak(scored)).cache()
    assert strong.count() == 35
    kept = combos.prune_overlapping(strong, 4).where("decision = 'kept'").orderBy("rank").collect()
    assert [sorted(r["attrs"]) for r in kept] == [
        ["agency", "agency_code", "cfda", "program"], ["agency", "cfda", "district", "program"],
        ["cfda", "city", "district", "program"], ["category", "cfda", "district", "program"],
    ]
    assert [round(r["strength"], 3) for r in kept] == [1.676, 1.650, 1.594, 1.567]
    assert combos.prune_overlapping(strong, 4, against="kept").where("decision = 'kept'").count() == 12


def test_overlap_by_subsets_is_overlap_by_pairs(spark, rel, strength):
    scored = combos.score_combinations(combos.list_combinations(spark, stats.attributes(rel), 4), stats.pair_strength(rel), 4)
    ranked = combos.rank_combinations(scored)
    for difference in (1, 2):
        rows = combos.prune_overlapping(ranked, 4, difference=difference).orderBy("rank").collect()
        listed = [(tuple(r["attrs"]), r["strength"]) for r in rows]
        naive = combos.naive_overlap(listed, strength, difference)
        assert [r["overlap"] for r in rows] == pytest.approx(naive, abs=1e-9)


def test_one_weak_edge_missing_is_pruned(strength):
    edges = [1.1556, 1.2169, 1.2169, 0.8113, 0.8113, 1.5613]
    assert (sum(edges) - 0.8113) / sum(edges) == pytest.approx(0.8802, abs=1e-4)


def test_removal_scores_and_children(rel):
    counted = stats.pair_counts(rel, [("agency", "agency_code"), ("agency", "program"), ("agency", "cfda")])
    bits = {(r["a"], r["b"]): r["bits"] for r in stats.joint_entropy(counted).collect()}
    share = {"cfda": 1 / 8, "program": 2 / 8, "agency_code": 3 / 8}
    scores = {a: (1 - s) * bits["agency", a] for a, s in share.items()}
    assert scores["cfda"] == pytest.approx(1.96875)
    assert scores["program"] == pytest.approx(1.6875)
    assert scores["agency_code"] == pytest.approx(0.9758, abs=1e-4)
    params = PRESETS["worked_example"]
    lhs = (("agency_code", "CODE_A"), ("cfda", "84.033"), ("program", "PELL"))
    ctx = refine.Context(params, [], {}, [1], [8], {}, {k: [v] for k, v in bits.items()})
    group = refine.Group(("agency", "AG_A"))
    seen = {(("cfda", "84.033"),): 1, (("program", "PELL"),): 2, (("agency_code", "CODE_A"),): 3}
    children = group._children(ctx, refine.Rule(lhs, 1, 0), 0, 8, lambda c, t: (seen[c], 0), params)
    assert [c.lhs for c in children] == [
        (("agency_code", "CODE_A"), ("program", "PELL")), (("agency_code", "CODE_A"), ("cfda", "84.033")),
    ]


def test_counters_of_the_two_introductory_rules(spark, rel):
    rules = rule(
        spark, ({"city": "CITY_A"}, ("district", "8")), ({"category": "FP", "agency": "AG_C"}, ("program", "SEC8")),
        ({"agency_code": "CODE_A", "program": "PELL", "cfda": "84.033"}, ("agency", "AG_A")),
    )
    rows = {r["rule_id"]: r for r in filtering.measure_on(rel, rules).collect()}
    counts = {k: (r["n_xy"], r["n_x"] - r["n_xy"], r["n"] - r["n_x"]) for k, r in rows.items()}
    assert counts == {"0": (3, 1, 4), "1": (2, 1, 5), "2": (0, 0, 8)}
    assert refine.chi2(3, 4, 0.2) == pytest.approx(2.2857, abs=1e-4)
    assert refine.chi2(1, 3, 0.1) == pytest.approx(1.0)
    assert refine.chi2(0, 8, 0.2) == pytest.approx(2.0)
    out = spark.range(1).select(
        checks.support(F.lit(3), F.lit(4)).alias("s"), checks.inconsistency(F.lit(1), F.lit(3)).alias("i"),
        checks.conviction(F.lit(0.75), F.lit(3 / 8)).alias("c"), checks.conviction(F.lit(2 / 3), F.lit(2 / 8)).alias("d"),
    ).first()
    assert (out["s"], out["i"]) == (pytest.approx(3 / 7), 0.25)
    assert (out["c"], out["d"]) == (pytest.approx(2.5), pytest.approx(2.25))
    found = {(r["row_id"], r["expected"]) for r in detect(rel, rules).collect()}
    assert found == {(1, "8"), (4, "SEC8")}


def test_generalisation(spark, rel):
    rules = rule(
        spark, ({"category": "GOV", "agency": "AG_A"}, ("program", "PELL")), ({"category": "HE", "agency": "AG_A"}, ("program", "PELL"))
    )
    merged = generalize.generalize(rules).cache()
    row = merged.select(text_of(F.col("lhs")).alias("lhs"), "rhs.value", F.size("members").alias("n")).collect()
    assert [tuple(r) for r in row] == [("agency=AG_A & category=_", "PELL", 2)]
    counted = filtering.measure_on(rel, merged.withColumn("rule_id", F.lit("g"))).first()
    assert (counted["n_xy"], counted["n_x"] - counted["n_xy"], counted["n"] - counted["n_x"]) == (2, 1, 5)


def test_candidates_mix_constants_that_never_meet(spark, rel):
    templates = candidates.rotate_consequents(
        spark.createDataFrame([(1, ["agency", "agency_code", "cfda", "program"])], "rank long, attrs array<string>")
    )
    found = candidates.instantiate(templates, stats.frequent_values(rel, 0.2), 4)
    texts = {(r[0], r[1]) for r in found.select(text_of(F.col("lhs")), "rhs.value").collect()}
    assert ("agency_code=CODE_A & cfda=84.063 & program=PELL", "AG_A") in texts
    assert ("agency=AG_C & agency_code=CODE_C & program=PELL", "14.317") in texts
    assert not any("84.033" in lhs for lhs, _ in texts)  # one row of eight is not frequent at 20 %
