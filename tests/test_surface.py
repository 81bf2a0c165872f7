"""Catalog, export, streams, evaluation and baselines."""

import random

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from condrules import registry
from condrules.operators import alternatives, filtering, generalize, lattice, stats
from condrules.operators.detect import apply_repairs, class_counts, detect, suggest_repairs
from condrules.params import PRESETS
from condrules.plans import catalog, evaluate, export
from condrules.plans.discover import combinations_in_one_scan, combinations_of, discover
from condrules.queries import surface
from condrules.queries.core import customers
from condrules.registry import queries
from condrules.sources import io
from condrules.sources import workloads as W
from condrules.streaming import incremental, monitor
from tests.test_worked_example import rule


def test_catalog_flow(spark):
    rules = rule(spark, ({"a": "1"}, ("b", "x")), ({"a": "2"}, ("b", "y")), ({"c": "_", "a": "3"}, ("b", "_")))
    book = catalog.new_catalog(rules)
    book = catalog.decide(book, ["0"], "accepted", "checked with an expert")
    book = catalog.add_rule(book, [("a", "9")], ("b", "z"))
    book = catalog.edit_rule(book, "1", [("a", "2"), ("d", "k")], ("b", "y"))
    assert {(r["folder"], r["n_rules"], r["n_accepted"]) for r in catalog.folders(book).collect()} == {
        ("a -> b", 2, 1), ("a,c -> b", 1, 0), ("a,d -> b", 1, 0),
    }
    assert catalog.rules_in(book, "a -> b").count() == 2
    assert [(r["part"], r["attr"]) for r in catalog.detail(book, "0").orderBy("at").collect()] == [("if", "a"), ("then", "b")]
    with pytest.raises(ValueError):
        catalog.decide(book, ["0"], "maybe")


def test_exported_statements_equal_detection(spark):
    draw = random.Random(1)
    rows = [(i, draw.choice("pq"), draw.choice("uv"), draw.choice(["x", "y", None])) for i in range(200)]
    rel = spark.createDataFrame(rows, "row_id long, a string, c string, b string")
    rel.createOrReplaceTempView("exported")
    for one in (({"a": "p"}, ("b", "x")), ({"a": "_"}, ("b", "_")), ({"a": "q", "c": "_"}, ("b", "_")), ({"a": "q", "c": "u"}, ("b", "y"))):
        rules = rule(spark, one)
        (statement,) = export.export_sql(rules, "exported", "spark")
        want = {r["row_id"] for r in detect(rel, rules).collect()}
        assert {r["row_id"] for r in spark.sql(statement).collect()} == want and want


def test_files(spark, tmp_path):
    rules = rule(spark, ({"a": "1"}, ("b", "x")), ({"a": "2"}, ("c", "y")))
    io.write_rules(rules, f"{tmp_path}/rules")
    assert spark.read.parquet(f"{tmp_path}/rules").count() == 2
    io.write_rules(rules, f"{tmp_path}/csv", "csv")
    assert io.open_relation(spark, f"{tmp_path}/csv", "csv", ["lhs"]).columns == ["lhs"]
    export.export_rule_file(rules, f"{tmp_path}/json")
    assert spark.read.json(f"{tmp_path}/json").count() == 2


def test_injection(spark, sf):
    rel = customers(spark, sf).cache()
    dirty, truth = evaluate.inject_inconsistencies(rel, 0.3)
    rows = truth.collect()
    assert all(r["clean"] != r["dirty"] for r in rows)
    assert 0.25 < len(rows) / (4 * rel.count()) < 0.35
    assert dirty.count() == rel.count() and dirty.columns == rel.columns
    one = rel.select("row_id", F.lit("only").alias("a"))
    same, none = evaluate.inject_inconsistencies(one, 0.9)
    assert none.count() == 0 and same.count() == one.count()


def test_repairs_bring_values_back(spark, sf):
    rel = customers(spark, sf)
    rules = filtering.drop_subsumed(alternatives.exhaustive_rules(rel, ["nation"], "region").withColumn("rule_id", F.sha2(F.to_json("lhs"), 256)))
    dirty, _ = evaluate.inject_inconsistencies(rel, 0.2, attrs=["region"])
    fixed = apply_repairs(dirty, suggest_repairs(dirty, rules, detect(dirty, rules)))
    assert fixed.select("row_id", "region").exceptAll(rel.select("row_id", "region")).count() == 0


def test_folds_and_t(spark, sf):
    parted = evaluate.with_folds(customers(spark, sf))
    assert {r["fold"] for r in parted.select("fold").distinct().collect()} == set(range(10))
    flat = spark.createDataFrame([(1.0, 1.0)] * 10, "a double, b double")
    assert evaluate.paired_t(flat, "a", "b").first()["t"] is None


def test_ten_folds_and_their_tests(spark, sf):
    folds = registry.queries()["experiment_accuracy"](spark, sf).collect()
    methods = {r["method"] for r in folds}
    assert methods == {"main", "main, live counters", "no early stop", "level-wise"}
    assert all(sum(r["method"] == m for r in folds) == 10 for m in methods)
    tested = registry.queries()["experiment_significance"](spark, sf).collect()
    assert len(tested) == 4 and all(r["n"] == 10 for r in tested)


def test_tool_flow(spark, sf):
    rows = registry.queries()["tool_flow"](spark, sf).collect()
    assert rows and all("SELECT" in r["statement"] and r["accepted"] == len(rows) for r in rows)


def test_streamed_counters_equal_batch(spark, tmp_path):
    draw = random.Random(3)
    rows = [(i, draw.choice("ab"), draw.choice("xy") if draw.random() < 0.5 else None) for i in range(400)]
    schema = "row_id long, a string, b string"
    rules = rule(spark, ({"a": "a"}, ("b", "x")), ({"a": "b"}, ("b", "y")), ({"b": "x"}, ("a", "a")))
    stream = _stream(spark, [rows[i : i + 100] for i in range(0, 400, 100)], schema, f"{tmp_path}/in")
    out = monitor.stateful_counters(stream, rules, PRESETS["smoke"].but(check_every=200, stability_window=2, stability_threshold=0.5))
    out.writeStream.format("memory").queryName("counted").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    last = {r["rule_id"]: r for r in spark.table("counted").where("rows_seen = 400").collect()}
    rel = spark.createDataFrame(rows, schema)
    want = {(r["rule_id"], r["class"]): r["n"] for r in class_counts(rel, rules).collect()}
    values = {r["attr"]: r["bits"] for r in stats.attribute_entropy(stats.value_counts(rel)).collect()}
    for k, r in last.items():
        assert (r["rc"], r["ri"], r["rv"]) == tuple(want[k, c] for c in ("consistent", "inconsistent", "irrelevant"))
        assert r["score"] == pytest.approx(r["support"] * (values["a"] + values["b"]))
        assert r["stable"]
    assert len(last) == 3


@pytest.mark.parametrize("size", ["sf0.001", "sf0.1"])
@pytest.mark.parametrize("name", ["main", "nostable", "live_conviction", "literal_generalization", "waves"])
def test_checkpoints_do_not_follow_size(spark, sf, monkeypatch, name, size):
    seen = []

    def stop(rel, params, **_):
        seen.append(params.check_every)
        raise InterruptedError

    monkeypatch.setattr(surface, "discover", stop)
    monkeypatch.setattr(surface, "discover_waves", stop)
    with pytest.raises(InterruptedError):
        queries()[f"discover_{name}"](spark, sf.replace("sf0.001", size))
    assert seen == [2000]


def test_lattice_levels(spark, sf):
    rel = W.flat12(spark, sf).select("row_id", "c_nation", "c_region", "l_linestatus").cache()
    rules = lattice.lattice_discover(rel, 0.03, 5.0, 0.0, 3).collect()
    assert rules and all(r["n_x"] == r["n_xy"] and len(r["lhs"]) == 1 for r in rules)
    with pytest.raises(ValueError):
        lattice.lattice_discover(rel, 0.03, attribute_budget=3)


def test_generalize_is_idempotent_and_pairwise_agrees(spark):
    rules = rule(spark, *[({"a": x, "b": y}, ("c", "k")) for x in "123" for y in "pq"], ({"a": "7", "b": "z"}, ("c", "m")))
    once = generalize.generalize(rules)
    keys = lambda df: {(str(r["lhs"]), str(r["rhs"])) for r in df.collect()}
    again = generalize.generalize(once.withColumn("rule_id", generalize.identity(F.col("lhs"), F.col("rhs"))))
    assert keys(once) == keys(again)
    assert len(keys(generalize.generalize(rules, False))) <= 7


def test_subsumption(spark):
    rules = rule(spark, ({"a": "1"}, ("c", "k")), ({"a": "1", "b": "2"}, ("c", "k")), ({"a": "1", "b": "2"}, ("c", "m")), ({"b": "2", "d": "3"}, ("c", "k")))
    assert {r["rule_id"] for r in filtering.drop_subsumed(rules).collect()} == {"0", "2", "3"}


def test_information_bounds(spark, sf):
    rel = W.flat12(spark, sf)
    alone = {r["attr"]: r["bits"] for r in stats.attribute_entropy(stats.value_counts(rel)).collect()}
    for r in stats.pair_strength(rel).collect():
        assert -1e-9 <= r["mi_bits"] <= min(alone[r["a"]], alone[r["b"]]) + 1e-9
        assert r["h_joint"] >= max(alone[r["a"]], alone[r["b"]]) - 1e-9
    wide = W.wide41(spark, sf, 300)
    packed = {(r["a"], r["b"]): r["mi_bits"] for r in stats.pair_strength(wide).collect()}
    few = ["c_nation", "c_region", "ship_lane"]
    for r in stats.pair_strength(wide.select("row_id", *few)).collect():
        assert packed[r["a"], r["b"]] == pytest.approx(r["mi_bits"], abs=1e-9)


def test_wide_relations(spark, sf):
    assert len(stats.attributes(W.wide41(spark, sf, 200))) == 41
    assert len(stats.attributes(W.wide102(spark, sf, 200))) == 102


def _stream(spark, rows, schema, folder):
    for i, part in enumerate(rows):
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(f"{folder}/{i}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/*")


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "row_id long, rule_id string, ts timestamp, user_id long"
    from datetime import datetime as at

    # the bound for late rows follows the newest event with a batch's delay
    times = [at(2024, 1, 1, 10), at(2024, 1, 1, 15), at(2024, 1, 1, 15, 10), at(2024, 1, 1, 10, 5), at(2024, 1, 2, 10), at(2024, 1, 2, 11)]
    parts = [[(i, "r", t, 1)] for i, t in enumerate(times)]
    stream = _stream(spark, parts, schema, tmp_path)
    out = monitor.tumbling(monitor.with_lateness(stream))
    query = out.writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    counts = {r["start"].hour: r["n"] for r in spark.table("late").collect()}
    assert counts.get(10) == 1 and counts.get(15) == 2
    assert monitor.dropped_late(query) == 1


def test_incremental_discovery_equals_batch(spark, tmp_path):
    draw = random.Random(5)
    rows = []
    for i in range(640):
        a = draw.choice("pqr")
        b = {"p": "x", "q": "y", "r": "z"}[a] if draw.random() > 0.1 else "x"
        rows.append((i, a, b, draw.choice("mn")))
    schema = "row_id long, a string, b string, c string"
    rel = spark.createDataFrame(rows, schema).cache()
    params = PRESETS["smoke"].but(combo_size=3, min_strength=0.0, min_support=0.1, check_every=160, stability_window=2, stability_threshold=0.01, order="natural")
    batch = discover(rel, params)
    stream = _stream(spark, [rows[i : i + 160] for i in range(0, 640, 160)], schema, f"{tmp_path}/in")
    live = incremental.IncrementalDiscovery(spark, incremental.start_context(rel, params), f"{tmp_path}/state")
    stream.writeStream.foreachBatch(live).option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start().awaitTermination()
    pick = lambda df: {(r["rule_id"], r["state"], r["rows_seen"], tuple(r["counts"])) for r in df.collect()}
    assert live.version == 3 and pick(live.rules()) == pick(batch.refined)


def test_tables_of_pairs_grow_with_a_task(spark, monkeypatch):
    draw = random.Random(11)
    names = "abcdefgh"
    rows = [(i, *[draw.choice([None, "u", *map(str, range(1 + i // 200))]) for _ in names[1:]], str(i)) for i in range(900)]
    rel = spark.createDataFrame(rows, "row_id long, " + ", ".join(f"{c} string" for c in names)).repartition(2)
    plain = rel.select(F.inline(F.array(*[
        F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), stats.symbol(a).alias("va"), stats.symbol(b).alias("vb")) for a, b in stats._pairs(list(names))
    ]))).groupBy("a", "b", "va", "vb").count()
    want = {tuple(r) for r in plain.collect()}
    for together, table, tables in ((50, 1 << 16, 1 << 23), (64, 30, 1 << 23), (100, 200, 500)):
        monkeypatch.setattr(stats, "_TOGETHER", together)
        monkeypatch.setattr(stats, "_TABLE", table)
        monkeypatch.setattr(stats, "_TABLES", tables)
        held = stats._Tables(stats._pairs(list(names)), list(names))
        part = pa.table({c: [r[k + 1] or "none" for r in rows] for k, c in enumerate(names)}).to_batches(max_chunksize=together)
        got = [x for b in part for x in held.add([c.of(b.column(k)) for k, c in enumerate(held.codes)])] + list(held.rest())
        counted = {}
        for b in got:
            for a, c, x, y, n in zip(*(col.to_pylist() for col in b.columns)):
                counted[a, c, x.replace("none", "∅"), y.replace("none", "∅")] = counted.get((a, c, x.replace("none", "∅"), y.replace("none", "∅")), 0) + n
        assert {(*k, n) for k, n in counted.items()} == want
    monkeypatch.undo()
    both = stats.pair_counts(rel).cache()
    assert {tuple(r) for r in both.collect()} == want
    assert {tuple(r) for r in stats.values_of_pairs(both, list(names)).collect()} == {tuple(r) for r in stats.value_counts(rel).collect()}


def test_wide_combinations_read_the_relation_once(spark, sf, monkeypatch):
    rel = W.wide41(spark, sf, 400)
    params = PRESETS["grants"]
    want = combinations_of(rel, params).orderBy("rank").collect()
    monkeypatch.setattr(surface, "settled", lambda df: pytest.fail("the relation is written"))
    got = surface._pruned(spark, rel, "grants").first()
    assert (got["strong"], got["kept"]) == (len(want), sum(r["decision"] == "kept" for r in want))
    own = combinations_in_one_scan(rel, params).orderBy("rank").collect()
    known = {tuple(r["attrs"]): r for r in want}
    assert len(own) == len(known) and all(r["decision"] == known[tuple(r["attrs"])]["decision"] for r in own)
    assert all(r["strength"] == pytest.approx(known[tuple(r["attrs"])]["strength"], abs=1e-11) for r in own)


def _given(spark, sf, path, **changed):
    """A folder of the rule engine's tables, some of them changed."""
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        df = spark.read.parquet(f"{sf}/{name}.parquet")
        changed.get(name, lambda x: x)(df).write.parquet(f"{path}/{name}.parquet")
    return str(path)


def test_combinations_are_of_attributes_with_values(spark, sf, tmp_path):
    listed = queries()["combinations_4"]
    assert listed(spark, _given(spark, sf, tmp_path / "none", lineitem=lambda x: x.limit(0))).count() == 0
    assert listed(spark, _given(spark, sf, tmp_path / "few", lineitem=lambda x: x.limit(5))).count() == 495


def test_fold_summaries_follow_the_table(spark, sf, tmp_path):
    other = _given(spark, sf, tmp_path, customer=lambda x: x.where("c_custkey % 3 > 0"))
    for name in ("cv_summary", "paired_t_stat"):
        assert any("customer" in f for f in queries()[name](spark, sf).inputFiles())
        assert sorted(queries()[name](spark, sf).collect()) != sorted(queries()[name](spark, other).collect())


def test_majority_folds_row_by_row(spark, sf):
    rel = customers(spark, sf)
    dirty, truth = evaluate.inject_inconsistencies(rel, 0.3)
    wrong = {(r["row_id"], r["attr"]) for r in truth.collect()}
    rows = evaluate.with_folds(dirty).collect()
    for got in evaluate.majority_folds(rel, ["nation", "nationkey"], "region", 0.3).collect():
        m, f, seen = got["method"], got["fold"], {}
        for r in rows:
            if r["fold"] != f:
                seen.setdefault(r[m], []).append(r["region"])
        rules = {x: max(set(ys), key=ys.count) for x, ys in seen.items() if 2 * max(map(ys.count, ys)) > len(ys)}
        test = [r for r in rows if r["fold"] == f]
        found = [r["row_id"] for r in test if r[m] in rules and r["region"] != rules[r[m]]]
        hits = sum((k, "region") in wrong for k in found)
        injected = sum((r["row_id"], a) in wrong for r in test for a in ("nation", "nationkey", "region", "segment"))
        assert got["precision"] == (pytest.approx(hits / len(found)) if found else None)
        assert got["recall"] == pytest.approx(hits / injected)
        assert (got["n_rules"], got["pruned"]) == (len(rules), sum(len(set(ys)) for ys in seen.values()) - len(rules))


def test_summary_of_made_up_folds(spark):
    rows = [("m", 0.1, f, 0.5 + f / 100, 0.25, 10.0 + f, 490, 20) for f in range(10)]
    (got,) = evaluate.cv_summary(spark.createDataFrame(rows, evaluate.FOLD)).collect()
    assert (got["precision"], got["recall"], got["seconds"], got["pruned"], got["folds"]) == (0.545, 0.25, 14.5, 490.0, 10)


def test_folds_are_run_for_each_query(spark, sf, monkeypatch):
    seen = []

    def run(rel, methods, rate):
        seen.append(rel.count())
        return [(m, rate, f, 0.5, 0.5, float(len(seen)), 1, 1) for m in ("main", "level-wise", "no early stop") for f in range(10)]

    monkeypatch.setattr(evaluate, "cross_validate", run)
    every = ["experiment_accuracy", "experiment_runtime", "experiment_pruned", "experiment_significance"]
    for name in every:
        assert queries()[name](spark, sf).count() > 0
    assert seen == [customers(spark, sf).count()] * len(every)


def test_wide_scans_are_compiled_in_small_methods(spark, sf, monkeypatch):
    key, seen = "spark.sql.codegen.hugeMethodLimit", []
    before = spark.conf.get(key)
    count = stats.pair_counts
    monkeypatch.setattr(stats, "pair_counts", lambda rel: (seen.append(int(spark.conf.get(key))), count(rel))[1])
    rel = spark.createDataFrame([(i, *["u", "v"] * 2) for i in range(20)], "row_id long, a string, b string, c string, d string")
    assert combinations_in_one_scan(rel, PRESETS["smoke"]).count() == 0
    assert seen == [8000] and spark.conf.get(key) == before
