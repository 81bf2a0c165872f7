"""Queries of the methods: statistics, combinations, candidates, checks, filters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators import alternatives, candidates, combos, counts, filtering, generalize, lattice, stats
from condrules.operators.detect import class_counts, classify, detect, rule_text, suggest_repairs

from condrules.plans import evaluate
from condrules.queries.sql import GOLD, with_
from condrules.schema import ITEM, item, one_text, text_of
from condrules.sources import workloads as W

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a function of (spark, sf_dir) under a key."""

    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


# ---- statistics -------------------------------------------------------------


@query("frequent_values", with_("SELECT attr, value, n, round(freq, 6) AS freq FROM freq", "freq"))
def frequent_values(spark: SparkSession, d: str) -> DataFrame:
    return stats.frequent_values(W.flat12(spark, d), 0.03).select("attr", "value", "n", F.round("freq", 6).alias("freq"))


@query("attribute_entropy", with_("SELECT attr, round(bits, 6) AS bits FROM ent", "ent"))
def attribute_entropy(spark: SparkSession, d: str) -> DataFrame:
    found = stats.attribute_entropy(stats.value_counts(W.flat12(spark, d)))
    return found.select("attr", F.round("bits", 6).alias("bits"))


@query("joint_entropy", with_("SELECT a, b, round(bits, 6) AS bits FROM jent", "jent"))
def joint_entropy(spark: SparkSession, d: str) -> DataFrame:
    found = stats.joint_entropy(stats.pair_counts(W.flat12(spark, d)))
    return found.select("a", "b", F.round("bits", 6).alias("bits"))


@query("pair_mutual_information", with_("SELECT a, b, round(mi, 6) + 0.0 AS mi_bits FROM mi", "mi"))
def pair_mutual_information(spark: SparkSession, d: str) -> DataFrame:
    found = stats.pair_strength(W.flat12(spark, d))
    return found.select("a", "b", (F.round("mi_bits", 6) + 0.0).alias("mi_bits"))


# ---- combinations -----------------------------------------------------------


def _attrs(df: DataFrame, *rest) -> DataFrame:
    return df.select(F.array_join("attrs", ",").alias("attrs"), *rest)


def _scored(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    listed = combos.list_combinations(spark, W.FLAT12, 4)
    return combos.score_combinations(listed, stats.pair_strength(rel), 4)


def _ranked(spark: SparkSession, d: str) -> DataFrame:
    return combos.rank_combinations(combos.prune_weak(_scored(spark, d)))


def _decided(spark: SparkSession, d: str) -> DataFrame:
    return combos.prune_overlapping(_ranked(spark, d), 4)


@query(
    "combinations_4",
    with_(
        "SELECT a.attr || ',' || b.attr || ',' || c.attr || ',' || d.attr AS attrs FROM att a JOIN att b ON b.attr > a.attr "
        "JOIN att c ON c.attr > b.attr JOIN att d ON d.attr > c.attr",
        "att",
    ),
)
def combinations_4(spark: SparkSession, d: str) -> DataFrame:
    """Combinations of the attributes that the relation has values of."""
    found = stats.value_counts(W.flat12(spark, d)).select("attr").distinct().collect()  # a row for each column at most
    listed = combos.list_combinations(spark, [r["attr"] for r in found], 4)
    return listed.select(F.concat_ws(",", "x0", "x1", "x2", "x3").alias("attrs"))




@query("combination_strength", with_("SELECT attrs, round(strength, 6) AS strength FROM scored", "scored"))
def combination_strength(spark: SparkSession, d: str) -> DataFrame:
    return _attrs(_scored(spark, d), F.round("strength", 6).alias("strength"))


@query("strong_combinations", with_("SELECT attrs, round(strength, 6) AS strength FROM ranked", "ranked"))
def strong_combinations(spark: SparkSession, d: str) -> DataFrame:
    return _attrs(combos.prune_weak(_scored(spark, d)), F.round("strength", 6).alias("strength"))


@query("combination_rank", with_("SELECT attrs, round(strength, 6) AS strength, rank FROM ranked", "ranked"))
def combination_rank(spark: SparkSession, d: str) -> DataFrame:
    return _attrs(_ranked(spark, d), F.round("strength", 6).alias("strength"), "rank")


_DECISION = "CASE WHEN overlap > 0.85 THEN 'pruned' ELSE 'kept' END AS decision"


@query("combination_overlap", with_(f"SELECT attrs, round(overlap, 6) AS overlap, {_DECISION} FROM decided", "decided"))
def combination_overlap(spark: SparkSession, d: str) -> DataFrame:
    return _attrs(_decided(spark, d), F.round("overlap", 6).alias("overlap"), "decision")


@query("kept_combinations", with_("SELECT attrs, rank FROM decided WHERE overlap <= 0.85", "decided"))
def kept_combinations(spark: SparkSession, d: str) -> DataFrame:
    return _attrs(_decided(spark, d).where("decision = 'kept'"), "rank")


def _greedy_sql() -> str:
    """Ranks in order; the kept combinations so far are a list of subset texts."""
    subsets = "[" + ", ".join(" || ',' || ".join(f"x{i}" for i in range(4) if i != z) for z in range(4)) + "]"
    edges = [(i, j) for i in range(4) for j in range(i + 1, 4)]
    covered = " + ".join(
        f"CASE WHEN {' OR '.join(f'list_contains(g.have, s[{z + 1}])' for z in range(4) if z not in e)} THEN e{e[0]}{e[1]} ELSE 0 END" for e in edges
    )
    step = f"SELECT r.rank, r.attrs, r.s, round(({covered}) / r.total, 12) > 0.85 AS pruned, g.have FROM walk g JOIN listed r ON r.rank = g.rank + 1"
    head = with_("", "ranked").rstrip().replace("WITH ", "WITH RECURSIVE ", 1)
    return (
        head + f",\nlisted AS (SELECT *, {subsets} AS s FROM ranked), walk AS (SELECT CAST(0 AS BIGINT) AS rank, CAST('' AS VARCHAR) AS attrs, "
        "CAST(true AS BOOLEAN) AS pruned, CAST([] AS VARCHAR[]) AS have UNION ALL "
        f"SELECT rank, attrs, pruned, CASE WHEN pruned THEN have ELSE list_concat(have, s) END FROM ({step})) "
        "SELECT attrs, rank FROM walk WHERE NOT pruned"
    )


@query("kept_combinations_greedy", _greedy_sql())
def kept_combinations_greedy(spark: SparkSession, d: str) -> DataFrame:
    found = combos.prune_overlapping(_ranked(spark, d), 4, against="kept")
    return _attrs(found.where("decision = 'kept'"), "rank")


@query(
    "prune_counts",
    with_(
        "SELECT CAST(495 AS BIGINT) AS total, count(*) AS strong, count(*) FILTER (overlap <= 0.85) AS kept, "
        "495 - count(*) FILTER (overlap <= 0.85) AS pruned FROM decided",
        "decided",
    ),
)
def prune_counts(spark: SparkSession, d: str) -> DataFrame:
    return evaluate.prune_report(_decided(spark, d), 495)


# ---- candidates -------------------------------------------------------------


@query(
    "minimal_dependencies",
    with_(
        "SELECT CASE z WHEN 0 THEN x1 || ',' || x2 || ',' || x3 WHEN 1 THEN x0 || ',' || x2 || ',' || x3 "
        "WHEN 2 THEN x0 || ',' || x1 || ',' || x3 ELSE x0 || ',' || x1 || ',' || x2 END AS lhs, "
        "CASE z WHEN 0 THEN x0 WHEN 1 THEN x1 WHEN 2 THEN x2 ELSE x3 END AS rhs FROM decided, range(4) r(z) WHERE overlap <= 0.85",
        "decided",
    ),
)
def minimal_dependencies(spark: SparkSession, d: str) -> DataFrame:
    turned = candidates.rotate_consequents(_decided(spark, d).where("decision = 'kept'"))
    return turned.select(F.array_join("lhs_attrs", ",").alias("lhs"), F.col("rhs_attr").alias("rhs"))


def _rule_rows(df: DataFrame) -> DataFrame:
    return df.select(text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"))


def _turned_sql(body: str) -> str:
    """``body`` for each place of the consequent; ``{y}`` is its column, ``{lhs}`` the others as a text."""
    parts = []
    for y in range(4):
        rest = [i for i in range(4) if i != y]
        lhs = " || ' & ' || ".join(f"x{i} || '=' || v{i}.value" for i in rest)
        parts.append(body.format(lhs=lhs, rhs=f"x{y} || '=' || v{y}.value", z=y))
    return " UNION ALL ".join(parts)


_CROSS_FROM = "FROM decided d " + " ".join(f"JOIN freq v{i} ON v{i}.attr = d.x{i}" for i in range(4)) + " WHERE overlap <= 0.85"


def _kept_candidates(spark: SparkSession, d: str) -> DataFrame:
    frequent = stats.frequent_values(W.flat12(spark, d), 0.03)
    return candidates.instantiate(candidates.rotate_consequents(_decided(spark, d).where("decision = 'kept'")), frequent, 4)


@query("candidate_rules", with_(_turned_sql("SELECT {lhs} AS lhs, {rhs} AS rhs " + _CROSS_FROM), "decided", "freq"))
def candidate_rules(spark: SparkSession, d: str) -> DataFrame:
    """All candidates of the kept combinations."""
    return _rule_rows(_kept_candidates(spark, d))


@query(
    "candidate_order",
    with_(
        "SELECT lhs, rhs, row_number() OVER (ORDER BY rank, y, lhs, rhs) AS gen_no FROM ("
        + _turned_sql("SELECT {lhs} AS lhs, {rhs} AS rhs, rank, x{z} AS y " + _CROSS_FROM + " AND rank = 1") + ")",
        "decided",
        "freq",
    ),
)
def candidate_order(spark: SparkSession, d: str) -> DataFrame:
    """Emission order of the strongest combination's candidates."""
    best = candidates.rotate_consequents(_decided(spark, d).where("rank = 1"))
    listed = candidates.instantiate(best, stats.frequent_values(W.flat12(spark, d), 0.03), 4)
    return candidates.order_candidates(listed).select(text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), "gen_no")


def _observed_sql() -> str:
    """Cells of the first kept combinations, by the values that rows have."""
    values = "CASE x{i} " + " ".join(f"WHEN '{a}' THEN {a}" for a in W.FLAT12) + " END"
    each = ", ".join(values.format(i=i) + f" AS w{i}" for i in range(4))
    head = f"(SELECT DISTINCT rank, x0, x1, x2, x3, {each} FROM decided, w3 WHERE overlap <= 0.85) d "
    froms = "FROM " + head + " ".join(f"JOIN freq v{i} ON v{i}.attr = d.x{i} AND v{i}.value = d.w{i}" for i in range(4))
    return _turned_sql("SELECT {lhs} AS lhs, {rhs} AS rhs " + froms)


@query("observed_candidates", with_(_observed_sql(), "decided", "freq"))
def observed_candidates(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    kept = [(r["rank"], list(r["attrs"])) for r in _decided(spark, d).where("decision = 'kept'").select("rank", "attrs").collect()]
    frequent: dict[str, list[str]] = {}
    for r in stats.frequent_values(rel, 0.03).select("attr", "value").collect():
        frequent.setdefault(r["attr"], []).append(r["value"])
    if not kept:
        return spark.createDataFrame([], "lhs string, rhs string")
    return _rule_rows(candidates.observed(rel, kept, frequent))


@query(
    "decomposed_rules",
    "SELECT 'nation=' || n_name AS lhs, unnest(['nationkey=' || CAST(n_nationkey AS VARCHAR), 'region=' || r_name]) AS rhs "
    "FROM nation JOIN region ON n_regionkey = r_regionkey",
)
def decomposed_rules(spark: SparkSession, d: str) -> DataFrame:
    """Rules with two consequents as rules with one."""
    places = W._places(spark, d, "c")
    both = F.array(item(F.lit("nationkey"), F.col("c_key").cast("string")), item(F.lit("region"), F.col("c_region")))
    rules = places.select(F.array(item(F.lit("nation"), F.col("c_nation"))).alias("lhs"), both.alias("rhs"))
    return _rule_rows(candidates.decompose(rules))


# ---- counters and checks ----------------------------------------------------


def gold_rules(spark: SparkSession) -> DataFrame:
    rows = [(g[0], [{"attr": g[1], "value": g[2], "is_wild": False}], {"attr": g[3], "value": g[4], "is_wild": False}) for g in GOLD]
    return spark.createDataFrame(rows, f"rule_id string, lhs array<{ITEM}>, rhs {ITEM}")


def _counted(rel: str) -> str:
    each = " UNION ALL ".join(
        f"SELECT '{g}' AS rule, count(*) FILTER ({la} = '{lv}' AND {ra} = '{rv}') AS rc, "
        f"count(*) FILTER ({la} = '{lv}' AND {ra} <> '{rv}') AS ri, count(*) FILTER ({la} <> '{lv}') AS rv FROM {rel}"
        for g, la, lv, ra, rv in GOLD
    )
    return f"counted AS ({each})"


def _gold_sql(body: str, rel: str = "w3dirty") -> str:
    return with_("", rel).rstrip() + ",\n" + _counted(rel) + "\n" + body


def _dirty_lines(spark: SparkSession, d: str) -> DataFrame:
    """The narrow relation with a tenth of its values replaced."""
    return evaluate.inject_inconsistencies(W.flat12(spark, d), 0.1)[0]


_CLASS_SQL = " UNION ALL ".join(
    f"SELECT '{g}' AS rule, row_id, CASE WHEN {ra} = '{rv}' THEN 'consistent' ELSE 'inconsistent' END AS class FROM w3 WHERE {la} = '{lv}'"
    for g, la, lv, ra, rv in GOLD
)


@query("row_classes", with_(_CLASS_SQL, "w3"))
def row_classes(spark: SparkSession, d: str) -> DataFrame:
    found = classify(W.flat12(spark, d), gold_rules(spark))
    return found.select(F.col("rule_id").alias("rule"), "row_id", "class")


_CLASS_COUNTS = " UNION ALL ".join(
    f"SELECT '{g}' AS rule, '{kind}' AS class, count(*) FILTER ({test}) AS n FROM w3"
    for g, la, lv, ra, rv in GOLD
    for kind, test in (
        ("consistent", f"{la} = '{lv}' AND {ra} = '{rv}'"),
        ("inconsistent", f"{la} = '{lv}' AND {ra} <> '{rv}'"),
        ("irrelevant", f"{la} <> '{lv}'"),
    )
)


@query("row_class_counts", with_(_CLASS_COUNTS, "w3"))
def row_class_counts(spark: SparkSession, d: str) -> DataFrame:
    """All three classes of rows under each rule."""
    return class_counts(W.flat12(spark, d), gold_rules(spark)).select(F.col("rule_id").alias("rule"), "class", "n")


def _gold_counters(spark: SparkSession, d: str) -> DataFrame:
    found = filtering.measure_on(_dirty_lines(spark, d), gold_rules(spark))
    return found.select(
        F.col("rule_id").alias("rule"), F.col("n_xy").alias("rc"), (F.col("n_x") - F.col("n_xy")).alias("ri"),
        (F.col("n") - F.col("n_x")).alias("rv"), "n", "n_y",
    )


@query("rule_counters", _gold_sql("SELECT rule, rc, ri, rv FROM counted"))
def rule_counters(spark: SparkSession, d: str) -> DataFrame:
    return _gold_counters(spark, d).select("rule", "rc", "ri", "rv")


_CHI = (
    "({a} - {p} * ({a} + {b})) * ({a} - {p} * ({a} + {b})) / ({p} * ({a} + {b})) + "
    "({b} - (1 - {p}) * ({a} + {b})) * ({b} - (1 - {p}) * ({a} + {b})) / ((1 - {p}) * ({a} + {b}))"
)


@query(
    "support_check",
    _gold_sql("SELECT rule, round(rc * 1.0 / (rc + rv), 6) AS support, rc * 1.0 / (rc + rv) >= 0.03 AS meets FROM counted"),
)
def support_check(spark: SparkSession, d: str) -> DataFrame:
    rc, rv = F.col("rc"), F.col("rv")
    return _gold_counters(spark, d).select(
        "rule", F.round(checks.support(rc, rv), 6).alias("support"), checks.support_expr(rc, rv, 0.03).alias("meets")
    )


@query(
    "inconsistency_check",
    _gold_sql("SELECT rule, round(ri * 1.0 / (ri + rc), 6) AS inconsistency, ri * 1.0 / (ri + rc) <= 0.05 AS meets FROM counted"),
)
def inconsistency_check(spark: SparkSession, d: str) -> DataFrame:
    rc, ri = F.col("rc"), F.col("ri")
    return _gold_counters(spark, d).select(
        "rule", F.round(checks.inconsistency(ri, rc), 6).alias("inconsistency"), checks.inconsistency_expr(ri, rc, 0.05).alias("meets")
    )


def _chi_sql(a: str, b: str, p: float) -> str:
    chi = _CHI.format(a=a, b=b, p=p)
    return f"SELECT rule, round({chi}, 6) AS chi2, {chi} > 6.6349 AS significant FROM counted"


def _chi(spark: SparkSession, d: str, a: str, b: str, p: float) -> DataFrame:
    chi = checks.chi2_two_way(F.col(a), F.col(b), p)
    return _gold_counters(spark, d).select("rule", F.round(chi, 6).alias("chi2"), (chi > 6.6349).alias("significant"))


@query("chi2_support", _gold_sql(_chi_sql("rc", "rv", 0.03)))
def chi2_support(spark: SparkSession, d: str) -> DataFrame:
    return _chi(spark, d, "rc", "rv", 0.03)


@query("chi2_inconsistency", _gold_sql(_chi_sql("ri", "rc", 0.05)))
def chi2_inconsistency(spark: SparkSession, d: str) -> DataFrame:
    return _chi(spark, d, "ri", "rc", 0.05)


@query(
    "penalised_counters",
    _gold_sql("SELECT rule, rc, CAST(0 AS BIGINT) AS ri, rv + ri AS rv, ri AS penalised FROM counted WHERE ri > 0"),
)
def penalised_counters(spark: SparkSession, d: str) -> DataFrame:
    counted = _gold_counters(spark, d).where("ri > 0")
    packed = F.struct("rc", "ri", "rv", F.lit(0).cast("long").alias("penalised"))
    return counted.select("rule", checks.penalise(packed).alias("c")).select("rule", "c.*")


# ---- prefixes ---------------------------------------------------------------

_BATCHES = 12


def _batched(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    return stats.with_batches(rel, 1, 7, rows=_BATCHES)


@query(
    "prefix_entropy",
    with_(
        "SELECT attr, batch_no, round(-sum(p * log2(p)), 6) AS bits FROM ("
        "SELECT attr, batch_no, n * 1.0 / sum(n) OVER (PARTITION BY attr, batch_no) AS p FROM ("
        "SELECT attr, k.batch_no, value, count(*) AS n FROM (SELECT row_id, batch_no, 'c_region' AS attr, c_region AS value FROM batched "
        "UNION ALL SELECT row_id, batch_no, 'ship_year', ship_year FROM batched) l JOIN (SELECT DISTINCT batch_no FROM batched) k "
        "ON l.batch_no <= k.batch_no GROUP BY attr, k.batch_no, value)) GROUP BY attr, batch_no",
        "batched",
    ),
)
def prefix_entropy(spark: SparkSession, d: str) -> DataFrame:
    found = stats.prefix_entropy(_batched(spark, d), ["c_region", "ship_year"])
    return found.select("attr", F.col("batch_no").cast("long").alias("batch_no"), F.round("bits", 6).alias("bits"))


@query(
    "prefix_joint_entropy",
    with_(
        "SELECT 'c_nation' AS a, 'c_region' AS b, batch_no, round(-sum(p * log2(p)), 6) AS bits FROM ("
        "SELECT batch_no, n * 1.0 / sum(n) OVER (PARTITION BY batch_no) AS p FROM ("
        "SELECT k.batch_no, c_nation, c_region, count(*) AS n FROM batched l JOIN (SELECT DISTINCT batch_no FROM batched) k "
        "ON l.batch_no <= k.batch_no GROUP BY k.batch_no, c_nation, c_region)) GROUP BY batch_no",
        "batched",
    ),
)
def prefix_joint_entropy(spark: SparkSession, d: str) -> DataFrame:
    found = stats.prefix_joint_entropy(_batched(spark, d), [("c_nation", "c_region")])
    return found.select("a", "b", F.col("batch_no").cast("long").alias("batch_no"), F.round("bits", 6).alias("bits"))


_PREFIX = (
    "SELECT k.batch_no, count(*) AS n, count(*) FILTER (l_returnflag = 'A') AS x, "
    "count(*) FILTER (l_returnflag = 'A' AND l_linestatus = 'F') AS xy FROM batched l "
    "JOIN (SELECT DISTINCT batch_no FROM batched) k ON l.batch_no <= k.batch_no GROUP BY k.batch_no"
)


def _prefix_counters(spark: SparkSession, d: str) -> DataFrame:
    rel = _batched(spark, d).select("row_id", "batch_no", "l_linestatus", "l_returnflag")
    patterns = counts.pattern_counts(rel, [["l_linestatus", "l_returnflag"]], {"l_linestatus": ["F", "O"], "l_returnflag": ["A", "N", "R"]})
    upto = counts.prefix_counts(patterns, stats.batch_sizes(rel))
    one = F.transform("lhs", one_text) == F.array(F.lit("l_returnflag=A"))
    return upto.where((F.col("rhs_attr") == "l_linestatus") & (F.col("rhs_value") == "F") & one)


@query("prefix_counters", with_(f"SELECT batch_no, xy AS rc, x - xy AS ri, n - x AS rv FROM ({_PREFIX})", "batched"))
def prefix_counters(spark: SparkSession, d: str) -> DataFrame:
    return _prefix_counters(spark, d).select(F.col("batch_no").cast("long").alias("batch_no"), "rc", "ri", "rv")


_SCORES = with_(
    f"SELECT s.batch_no, xy * 1.0 / (xy + n - x) * (e.bits + f.bits) AS score FROM ({_PREFIX}) s, "
    "LATERAL (SELECT -sum(p * log2(p)) AS bits FROM (SELECT count(*) * 1.0 / s.n AS p FROM batched b WHERE b.batch_no <= s.batch_no "
    "GROUP BY l_returnflag)) e, LATERAL (SELECT -sum(p * log2(p)) AS bits FROM (SELECT count(*) * 1.0 / s.n AS p FROM batched b "
    "WHERE b.batch_no <= s.batch_no GROUP BY l_linestatus)) f",
    "batched",
)


def _scores(spark: SparkSession, d: str) -> DataFrame:
    bits = stats.prefix_entropy(_batched(spark, d), ["l_returnflag", "l_linestatus"])
    total = bits.groupBy("batch_no").agg(F.sum("bits").alias("bits"))
    joined = _prefix_counters(spark, d).join(total, "batch_no")
    return joined.select(
        F.col("batch_no").cast("long").alias("batch_no"), checks.stability_score(F.col("rc"), F.col("rv"), F.col("bits")).alias("score")
    )


@query("stability_scores", f"SELECT batch_no, round(score, 6) AS score FROM ({_SCORES})")
def stability_scores(spark: SparkSession, d: str) -> DataFrame:
    return _scores(spark, d).select("batch_no", F.round("score", 6).alias("score"))


@query(
    "stability_flags",
    "SELECT batch_no, round(sd / mean, 6) AS cv, n = 10 AND mean > 0 AND sd / mean <= 0.025 AS stable FROM (SELECT batch_no, "
    "stddev_pop(score) OVER w AS sd, avg(score) OVER w AS mean, count(*) OVER w AS n "
    f"FROM ({_SCORES}) WINDOW w AS (ORDER BY batch_no ROWS BETWEEN 9 PRECEDING AND CURRENT ROW))",
)
def stability_flags(spark: SparkSession, d: str) -> DataFrame:
    last = Window.orderBy("batch_no").rowsBetween(-9, 0)
    sd, mean, n = F.stddev_pop("score").over(last), F.avg("score").over(last), F.count(F.lit(1)).over(last)
    framed = _scores(spark, d).select("batch_no", sd.alias("sd"), mean.alias("mean"), n.alias("n"))
    cv = F.col("sd") / F.col("mean")
    return framed.select("batch_no", F.round(cv, 6).alias("cv"), ((F.col("n") == 10) & (F.col("mean") > 0) & (cv <= 0.025)).alias("stable"))


# ---- refinement steps -------------------------------------------------------

_SPECIFIC = {"c_region": "ASIA", "l_returnflag": "A", "ship_year": "1995"}  # antecedent; the consequent is l_linestatus=F


def _removal_sql() -> str:
    parts = []
    for a, v in _SPECIFIC.items():
        first, second = sorted((a, "l_linestatus"))
        parts.append(
            f"SELECT '{a}' AS attr, (1 - (SELECT count(*) FROM w3 WHERE {a} = '{v}' AND l_linestatus = 'F') * 1.0 / (SELECT t FROM tot)) "
            f"* (SELECT bits FROM jent WHERE a = '{first}' AND b = '{second}') AS score"
        )
    return "SELECT attr, score, row_number() OVER (ORDER BY score DESC, attr) AS r FROM (" + " UNION ALL ".join(parts) + ")"


def _removal(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    rule = spark.createDataFrame(list(_SPECIFIC.items()), "attr string, value string")
    pairs = [tuple(sorted((a, "l_linestatus"))) for a in _SPECIFIC]
    counted = stats.pair_counts(rel, pairs)
    bits = stats.joint_entropy(counted)
    other = F.when(F.col("a") == "l_linestatus", F.col("b")).otherwise(F.col("a"))
    with_rhs = counted.select(
        other.alias("attr"), F.when(F.col("a") == "l_linestatus", F.col("vb")).otherwise(F.col("va")).alias("value"),
        F.when(F.col("a") == "l_linestatus", F.col("va")).otherwise(F.col("vb")).alias("y"), "n",
    ).where("y = 'F'")
    total = counted.groupBy("a", "b").agg(F.sum("n").alias("t")).join(bits, ["a", "b"]).select(other.alias("attr"), "t", "bits")
    scored = rule.join(total, "attr").join(with_rhs, ["attr", "value"], "left").select(
        "attr", checks.removal_score(F.coalesce("n", F.lit(0)) / F.col("t"), F.col("bits")).alias("score")
    )
    rank = F.row_number().over(Window.orderBy(F.desc("score"), "attr"))
    return scored.withColumn("r", rank)


@query("removal_scores", with_(f"SELECT attr, round(score, 6) AS score FROM ({_removal_sql()})", "w3", "tot", "jent"))
def removal_scores(spark: SparkSession, d: str) -> DataFrame:
    return _removal(spark, d).select("attr", F.round("score", 6).alias("score"))


def _child_sql(limit: int) -> str:
    cases = " ".join(
        f"WHEN '{a}' THEN '" + " & ".join(f"{b}={v}" for b, v in sorted(_SPECIFIC.items()) if b != a) + "'" for a in _SPECIFIC
    )
    return f"SELECT CASE attr {cases} END AS lhs, r AS place FROM ({_removal_sql()}) WHERE r <= {limit}"


def _children(spark: SparkSession, d: str, k: int) -> DataFrame:
    lhs = F.array(*[item(F.lit(a), F.lit(v)) for a, v in sorted(_SPECIFIC.items())])
    top = _removal(spark, d).where(F.col("r") <= k).select(lhs.alias("lhs"), "attr", "r")
    return top.select(text_of(F.filter("lhs", lambda x: x["attr"] != F.col("attr"))).alias("lhs"), F.col("r").cast("long").alias("place"))


@query("removal_top_k", with_(_child_sql(2), "w3", "tot", "jent"))
def removal_top_k(spark: SparkSession, d: str) -> DataFrame:
    return _children(spark, d, 2)


@query("dedup_children", with_(f"SELECT lhs FROM ({_child_sql(3)}) WHERE place <> 1", "w3", "tot", "jent"))
def dedup_children(spark: SparkSession, d: str) -> DataFrame:
    """Children of which one was recorded before."""
    recorded = _children(spark, d, 1).select("lhs")
    return _children(spark, d, 3).select("lhs").join(recorded, "lhs", "left_anti")


# ---- filters, generalisation ------------------------------------------------

_C3 = ["nation", "nationkey", "region"]


def customers(spark: SparkSession, d: str) -> DataFrame:
    """``row_id, nation, nationkey, region, segment`` of customers."""
    base = W.table(spark, d, "customer").join(F.broadcast(W._places(spark, d, "c")), F.col("c_nationkey") == F.col("c_key"))
    return base.select(
        F.col("c_custkey").alias("row_id"), F.col("c_nation").alias("nation"), F.col("c_nationkey").cast("string").alias("nationkey"),
        F.col("c_region").alias("region"), F.col("c_mktsegment").alias("segment"),
    )


def _pair_rules_sql() -> str:
    parts = []
    for x in ("nation", "nationkey", "segment"):
        parts.append(
            f"SELECT '{x}=' || {x} AS lhs, 'region=' || region AS rhs, count(*) AS n_xy, "
            f"(SELECT count(*) FROM cnr b WHERE b.{x} = cnr.{x}) AS n_x, "
            f"(SELECT count(*) FROM cnr b WHERE b.region = cnr.region) AS n_y FROM cnr GROUP BY {x}, region"
        )
    return " UNION ALL ".join(parts)


def _pair_rules(spark: SparkSession, d: str) -> DataFrame:
    rel = customers(spark, d)
    found = None
    for x in ("nation", "nationkey", "segment"):
        part = alternatives.exhaustive_rules(rel, [x], "region")
        found = part if found is None else found.unionByName(part)
    total = rel.count()
    n_y = rel.groupBy("region").agg(F.count(F.lit(1)).alias("n_y"))
    joined = found.join(F.broadcast(n_y), F.col("rhs.value") == F.col("region"))
    return joined.withColumn("n", F.lit(total).cast("long"))


@query(
    "rule_support",
    with_(f"SELECT lhs, rhs, round(n_xy * 1.0 / (n_xy + (SELECT count(*) FROM cnr) - n_x), 6) AS support FROM ({_pair_rules_sql()})", "cnr"),
)
def rule_support(spark: SparkSession, d: str) -> DataFrame:
    rules = _pair_rules(spark, d)
    support = checks.support(F.col("n_xy"), F.col("n") - F.col("n_x"))
    return rules.select(text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), F.round(support, 6).alias("support"))


@query(
    "rule_conviction",
    with_(
        "SELECT lhs, rhs, round(n_xy * 1.0 / n_x, 6) AS confidence, n_xy = n_x AS is_exact, CASE WHEN n_xy < n_x THEN "
        f"round((1 - n_y * 1.0 / (SELECT count(*) FROM cnr)) / (1 - n_xy * 1.0 / n_x), 6) END AS conviction FROM ({_pair_rules_sql()})",
        "cnr",
    ),
)
def rule_conviction(spark: SparkSession, d: str) -> DataFrame:
    conf = checks.confidence(F.col("n_xy"), F.col("n_x") - F.col("n_xy"))
    conviction = checks.conviction(conf, F.col("n_y") / F.col("n"))
    return _pair_rules(spark, d).select(
        text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), F.round(conf, 6).alias("confidence"),
        (F.col("n_xy") == F.col("n_x")).alias("is_exact"), F.round(conviction, 6).alias("conviction"),
    )


def _exact_rules(spark: SparkSession, d: str, attrs: list[str]) -> DataFrame:
    found = alternatives.exhaustive_rules(customers(spark, d), attrs, "region").where("n_x = n_xy")
    text = F.concat(text_of(F.col("lhs")), F.lit("->"), one_text(F.col("rhs")))
    return found.select(F.sha2(text, 256).alias("rule_id"), "lhs", "rhs")


def _exact_sql() -> str:
    """Exact rules over nation and segment, with the conditions in columns that may be null."""
    return (
        "e AS (SELECT nation, segment, min(region) AS region FROM (SELECT nation, CAST(NULL AS VARCHAR) AS segment, region FROM cnr "
        "UNION ALL SELECT CAST(NULL AS VARCHAR), segment, region FROM cnr UNION ALL SELECT nation, segment, region FROM cnr) "
        "GROUP BY nation, segment HAVING count(DISTINCT region) = 1)"
    )


@query(
    "unsubsumed_rules",
    with_("", "cnr").rstrip() + ", " + _exact_sql() + " SELECT concat_ws(' & ', 'nation=' || nation, 'segment=' || segment) AS lhs, "
    "'region=' || region AS rhs FROM e a WHERE NOT EXISTS (SELECT 1 FROM e b WHERE b.region = a.region "
    "AND (b.nation IS NULL OR b.nation = a.nation) AND (b.segment IS NULL OR b.segment = a.segment) "
    "AND (b.nation IS NULL) <> (b.segment IS NULL) AND a.nation IS NOT NULL AND a.segment IS NOT NULL)",
)
def unsubsumed_rules(spark: SparkSession, d: str) -> DataFrame:
    return _rule_rows(filtering.drop_subsumed(_exact_rules(spark, d, ["nation", "segment"])))


@query(
    "generalized_rules_round1",
    with_(
        "SELECT 'nation=_' AS lhs, 'region=' || region AS rhs, count(DISTINCT nation) AS n_members FROM cnr GROUP BY region "
        "HAVING count(DISTINCT nation) > 1",
        "cnr",
    ),
)
def generalized_rules_round1(spark: SparkSession, d: str) -> DataFrame:
    rules = _exact_rules(spark, d, ["nation"]).withColumn("members", F.array("rule_id"))
    merged = generalize.generalize_round(rules)
    return merged.select(
        text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), F.size("members").cast("long").alias("n_members")
    )


@query(
    "generalized_rules_fixpoint",
    with_(
        "SELECT 'nation=_ & segment=_' AS lhs, 'region=' || region AS rhs, count(*) AS n_members FROM (SELECT DISTINCT nation, segment, region FROM cnr) "
        "GROUP BY region HAVING count(DISTINCT nation) > 1 AND count(DISTINCT segment) > 1",
        "cnr",
    ),
)
def generalized_rules_fixpoint(spark: SparkSession, d: str) -> DataFrame:
    """Merging of rules over two conditions until nothing changes: two rounds."""
    rules = _exact_rules(spark, d, ["nation", "segment"]).where(F.size("lhs") == 2)
    merged = generalize.generalize(rules, allow_rhs_wildcard=False)
    return merged.select(
        text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), F.size("members").cast("long").alias("n_members")
    )


# ---- detection and measures -------------------------------------------------


def _dirty(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return evaluate.inject_inconsistencies(customers(spark, d), 0.3)


def _region_rules(spark: SparkSession, d: str) -> DataFrame:
    return _exact_rules(spark, d, ["nation"])


_VIOLATED = (
    "SELECT row_id, 'nation=' || d.nation || ' -> region=' || m.region AS rule, d.region AS observed, m.region AS expected "
    "FROM dirty d JOIN (SELECT DISTINCT nation, region FROM cnr) m ON m.nation = d.nation WHERE d.region <> m.region"
)


@query("inject_30pct", with_("SELECT row_id, attr, clean, dirty FROM truth", "truth"))
def inject_30pct(spark: SparkSession, d: str) -> DataFrame:
    return _dirty(spark, d)[1]


@query("injected_relation", with_("SELECT * FROM dirty", "dirty"))
def injected_relation(spark: SparkSession, d: str) -> DataFrame:
    return _dirty(spark, d)[0]


@query("violations_constant", with_(_VIOLATED, "dirty", "cnr"))
def violations_constant(spark: SparkSession, d: str) -> DataFrame:
    rules = _region_rules(spark, d)
    found = detect(_dirty(spark, d)[0], rules)
    return found.join(F.broadcast(rule_text(rules)), "rule_id").select("row_id", "rule", "observed", "expected")


@query(
    "violations_variable",
    with_(
        "SELECT d.row_id, d.region AS observed, m.region AS expected FROM dirty d JOIN (SELECT nation, region FROM (SELECT nation, region, "
        "row_number() OVER (PARTITION BY nation ORDER BY count(*) DESC, region DESC) AS r FROM dirty GROUP BY nation, region) WHERE r = 1) m "
        "ON m.nation = d.nation WHERE d.region <> m.region",
        "dirty",
    ),
)
def violations_variable(spark: SparkSession, d: str) -> DataFrame:
    wild = [("v", [{"attr": "nation", "value": "_", "is_wild": True}], {"attr": "region", "value": "_", "is_wild": True})]
    rule = spark.createDataFrame(wild, f"rule_id string, lhs array<{ITEM}>, rhs {ITEM}")
    return detect(_dirty(spark, d)[0], rule).select("row_id", "observed", "expected")


@query(
    "repair_suggestions",
    with_(
        "SELECT row_id, observed, suggested, votes FROM (SELECT *, row_number() OVER (PARTITION BY row_id ORDER BY votes DESC, suggested) AS r "
        "FROM (SELECT d.row_id, d.region AS observed, m.region AS suggested, count(*) AS votes FROM dirty d JOIN ("
        "SELECT DISTINCT 'a' AS k, nation AS v, region FROM cnr UNION ALL SELECT DISTINCT 'b', nationkey, region FROM cnr) m "
        "ON (k = 'a' AND v = d.nation) OR (k = 'b' AND v = d.nationkey) WHERE d.region <> m.region GROUP BY 1, 2, 3)) WHERE r = 1",
        "dirty",
        "cnr",
    ),
)
def repair_suggestions(spark: SparkSession, d: str) -> DataFrame:
    rules = _region_rules(spark, d).unionByName(_exact_rules(spark, d, ["nationkey"]))
    dirty = _dirty(spark, d)[0]
    found = suggest_repairs(dirty, rules, detect(dirty, rules))
    return found.select("row_id", "observed", "suggested", "votes")


_SCORED_SQL = (
    "v AS (SELECT DISTINCT row_id, 'region' AS attr FROM ({v})), c AS (SELECT (SELECT count(*) FROM v) AS detected, "
    "(SELECT count(*) FROM truth) AS injected, (SELECT count(*) FROM v JOIN truth t ON t.row_id = v.row_id AND t.attr = v.attr) AS hits) "
    "SELECT detected, injected, hits, round(hits * 1.0 / detected, 6) AS precision, round(hits * 1.0 / injected, 6) AS recall FROM c"
)


@query("precision_recall", with_("", "dirty", "truth", "cnr").rstrip() + ",\n" + _SCORED_SQL.format(v=_VIOLATED))
def precision_recall(spark: SparkSession, d: str) -> DataFrame:
    dirty, truth = _dirty(spark, d)
    return evaluate.score(detect(dirty, _region_rules(spark, d)), truth)


@query(
    "precision_recall_record",
    with_("", "dirty", "truth", "cnr").rstrip()
    + f",\nv AS (SELECT DISTINCT row_id FROM ({_VIOLATED})), u AS (SELECT DISTINCT row_id FROM truth), c AS (SELECT (SELECT count(*) FROM v) "
    "AS detected, (SELECT count(*) FROM u) AS injected, (SELECT count(*) FROM v JOIN u ON u.row_id = v.row_id) AS hits) "
    "SELECT detected, injected, hits, round(hits * 1.0 / detected, 6) AS precision, round(hits * 1.0 / injected, 6) AS recall FROM c",
)
def precision_recall_record(spark: SparkSession, d: str) -> DataFrame:
    dirty, truth = _dirty(spark, d)
    return evaluate.score(detect(dirty, _region_rules(spark, d)), truth, "record")


@query(
    "precision_recall_witness",
    with_("", "dirty", "truth", "cnr").rstrip()
    + f",\nv AS (SELECT DISTINCT row_id FROM ({_VIOLATED})), c AS (SELECT (SELECT count(*) FROM v) AS detected, (SELECT count(*) FROM truth) AS injected, "
    "(SELECT count(*) FROM v JOIN truth t ON t.row_id = v.row_id AND t.attr = 'region') AS hits, "
    "(SELECT count(DISTINCT v.row_id) FROM v JOIN truth t ON t.row_id = v.row_id AND t.attr IN ('nation', 'region')) AS seen) "
    "SELECT detected, injected, hits, round(seen * 1.0 / detected, 6) AS precision, round(hits * 1.0 / injected, 6) AS recall FROM c",
)
def precision_recall_witness(spark: SparkSession, d: str) -> DataFrame:
    dirty, truth = _dirty(spark, d)
    rules = _region_rules(spark, d)
    return evaluate.score(detect(dirty, rules), truth, "witness", rules)


@query(
    "fold_sizes",
    "SELECT CAST(CAST('0x' || substr(md5('1/fold|' || CAST(c_custkey AS VARCHAR)), 1, 8) AS BIGINT) % 10 AS INTEGER) AS fold, "
    "count(*) AS n FROM customer GROUP BY 1",
)
def fold_sizes(spark: SparkSession, d: str) -> DataFrame:
    return evaluate.with_folds(customers(spark, d)).groupBy("fold").agg(F.count(F.lit(1)).alias("n"))


_FOLD_METHODS, _FOLD_RATES = ["nation", "nationkey"], [0.1, 0.3]
_DRAWN = "CAST('0x' || substr(md5('1/{}|' || CAST({} AS VARCHAR){}), 1, 8) AS BIGINT)"
_BY_ATTR = " || '|' || l.attr"
_FOLD_SQL = with_("", "dom", "cnrlong").rstrip() + ",\n" + (
    f"rates(rate, bound) AS (VALUES {', '.join(f'(CAST({r} AS DOUBLE), {int(r * 2**32)})' for r in _FOLD_RATES)}), "
    f"fhits AS (SELECT rate, l.row_id, l.attr, d.i, d.size, {_DRAWN.format('new', 'l.row_id', _BY_ATTR)} AS h "
    "FROM cnrlong l JOIN dom d ON d.attr = l.attr AND d.value = l.value JOIN rates ON "
    f"{_DRAWN.format('hit', 'l.row_id', _BY_ATTR)} < bound WHERE size > 1), "
    f"ftruth AS (SELECT rate, h.row_id, h.attr, d.value AS dirty, {_DRAWN.format('fold', 'h.row_id', '')} % 10 AS fold FROM fhits h JOIN dom d "
    "ON d.attr = h.attr AND d.i = h.h % (h.size - 1) + CASE WHEN h.h % (h.size - 1) < h.i THEN 0 ELSE 1 END), "
    "fcells AS (SELECT r.rate, l.row_id, l.attr, coalesce(t.dirty, l.value) AS value FROM cnrlong l CROSS JOIN rates r "
    "LEFT JOIN ftruth t ON t.rate = r.rate AND t.row_id = l.row_id AND t.attr = l.attr), "
    f"frows AS (SELECT a.rate, a.row_id, {_DRAWN.format('fold', 'a.row_id', '')} % 10 AS fold, a.attr AS method, a.value AS x, b.value AS y FROM fcells a "
    "JOIN fcells b ON a.rate = b.rate AND a.row_id = b.row_id AND b.attr = 'region' WHERE a.attr IN ('nation', 'nationkey')), "
    "ftrain AS (SELECT rate, method, k AS fold, x, y, count(*) AS n FROM frows JOIN range(10) f(k) ON fold <> k GROUP BY ALL), "
    "fjudged AS (SELECT *, 2 * n > sum(n) OVER (PARTITION BY rate, method, fold, x) AS rule FROM ftrain), "
    "ffound AS (SELECT r.rate, r.method, r.fold, count(*) AS detected, count(t.row_id) AS hits FROM frows r JOIN fjudged u ON u.rule AND u.rate = r.rate "
    "AND u.method = r.method AND u.fold = r.fold AND u.x = r.x LEFT JOIN ftruth t ON t.rate = r.rate AND t.row_id = r.row_id AND t.attr = 'region' "
    "WHERE r.y <> u.y GROUP BY ALL), "
    "folds AS (SELECT method, rate, fold, hits / detected AS precision, coalesce(hits, 0) / injected AS recall, pruned, n_rules FROM ("
    "SELECT rate, method, fold, count(*) FILTER (NOT rule) AS pruned, count(*) FILTER (rule) AS n_rules FROM fjudged GROUP BY ALL) "
    "LEFT JOIN ffound USING (rate, method, fold) LEFT JOIN (SELECT rate, fold, count(*) AS injected FROM ftruth GROUP BY ALL) USING (rate, fold))"
)


def _fold_rows(spark: SparkSession, d: str) -> DataFrame:
    """Ten folds of the customers' relation at two rates: the region by nation, and by its key."""
    rel = customers(spark, d)
    low, high = (evaluate.majority_folds(rel, _FOLD_METHODS, "region", rate) for rate in _FOLD_RATES)
    return low.unionByName(high)


@query(
    "cv_summary",
    f"{_FOLD_SQL} SELECT method, rate, round(avg(precision), 6) AS precision, round(avg(recall), 6) AS recall, "
    "round(avg(pruned), 6) AS pruned, count(*) AS folds FROM folds GROUP BY method, rate",
)
def cv_summary(spark: SparkSession, d: str) -> DataFrame:
    """Means over folds; their seconds are wall-clock time, which no SQL has (see ``experiment_runtime``)."""
    return evaluate.cv_summary(_fold_rows(spark, d).withColumn("seconds", F.lit(None).cast("double"))).drop("seconds")


@query(
    "paired_t_stat",
    f"{_FOLD_SQL}, p AS (SELECT a.rate, a.recall - b.recall AS d FROM folds a JOIN folds b ON a.rate = b.rate AND a.fold = b.fold "
    "WHERE a.method = 'nation' AND b.method = 'nationkey') SELECT rate, count(*) AS n, round(avg(d), 6) AS mean, "
    "round(avg(d) / (stddev_samp(d) / sqrt(count(*))), 6) AS t, abs(avg(d) / (stddev_samp(d) / sqrt(count(*)))) > 3.2498 AS significant FROM p GROUP BY rate",
)
def paired_t_stat(spark: SparkSession, d: str) -> DataFrame:
    folds = _fold_rows(spark, d).groupBy("rate", "fold")
    recall = lambda m: F.max(F.when(F.col("method") == m, F.col("recall")))
    return evaluate.paired_t(folds.agg(recall("nation").alias("a"), recall("nationkey").alias("b")), "a", "b", ["rate"])


# ---- baselines --------------------------------------------------------------

def _level(spark: SparkSession, d: str, k: int) -> DataFrame:
    grid = lattice.Lattice(W.flat12(spark, d), 0.03, 4)
    level = grid.first
    for size in range(2, k + 1):
        level = grid.count_sets(grid.next_candidates(level, size), size).where(F.col("n") >= grid.least)
    return level.select(text_of(grid.constants.described(F.col("key"), 4)).alias("items"), "n")


@query("lattice_level_1", with_("SELECT attr || '=' || value AS items, n FROM vc, tot WHERE n >= 0.03 * t", "vc", "tot"))
def lattice_level_1(spark: SparkSession, d: str) -> DataFrame:
    return _level(spark, d, 1)


@query(
    "lattice_level_2",
    with_("SELECT a || '=' || va || ' & ' || b || '=' || vb AS items, n FROM pc, tot WHERE n >= 0.03 * t", "pc", "tot"),
)
def lattice_level_2(spark: SparkSession, d: str) -> DataFrame:
    return _level(spark, d, 2)


def _lattice_sql() -> str:
    """Frequent sets by joining frequent conditions of a row; rules of all levels; minimal ones."""
    parts = [
        "it AS (SELECT attr, value, n, row_number() OVER (ORDER BY attr, value) AS id, dense_rank() OVER (ORDER BY attr) AS g FROM vc, tot WHERE n >= 0.03 * t)",
        "o AS (SELECT row_id, id, g FROM long JOIN it ON it.attr = long.attr AND it.value = long.value)",
        "f1 AS (SELECT [id] AS s, n FROM it)",
        "f2 AS (SELECT [a.id, b.id] AS s, count(*) AS n FROM o a JOIN o b ON a.row_id = b.row_id AND b.g > a.g GROUP BY a.id, b.id "
        "HAVING count(*) >= 0.03 * (SELECT t FROM tot))",
        "p2 AS (SELECT a.row_id, a.id AS i, b.id AS j, b.g AS g FROM o a JOIN o b ON a.row_id = b.row_id AND b.g > a.g "
        "SEMI JOIN f2 ON f2.s[1] = a.id AND f2.s[2] = b.id)",
        "f3 AS (SELECT [i, j, c.id] AS s, count(*) AS n FROM p2 JOIN o c ON c.row_id = p2.row_id AND c.g > p2.g GROUP BY i, j, c.id "
        "HAVING count(*) >= 0.03 * (SELECT t FROM tot))",
        "p3 AS (SELECT p2.row_id, i, j, c.id AS k, c.g AS g FROM p2 JOIN o c ON c.row_id = p2.row_id AND c.g > p2.g "
        "SEMI JOIN f3 ON f3.s[1] = i AND f3.s[2] = j AND f3.s[3] = c.id)",
        "f4 AS (SELECT [i, j, k, c.id] AS s, count(*) AS n FROM p3 JOIN o c ON c.row_id = p3.row_id AND c.g > p3.g GROUP BY i, j, k, c.id "
        "HAVING count(*) >= 0.03 * (SELECT t FROM tot))",
        "f AS (SELECT * FROM f1 UNION ALL SELECT * FROM f2 UNION ALL SELECT * FROM f3 UNION ALL SELECT * FROM f4)",
        "turned AS (SELECT s, n AS n_xy, unnest(s) AS y FROM f WHERE len(s) > 1)",
        "ru AS (SELECT list_filter(u.s, lambda x: x <> u.y) AS lhs, y, n_xy, f.n AS n_x FROM turned u JOIN f ON f.s = list_filter(u.s, lambda x: x <> u.y) "
        "WHERE n_xy >= 0.95 * f.n)",
        "mi0 AS (SELECT * FROM ru a WHERE NOT EXISTS (SELECT 1 FROM ru b WHERE b.y = a.y AND len(b.lhs) < len(a.lhs) AND list_has_all(a.lhs, b.lhs)))",
    ]
    return (
        with_("", "vc", "tot", "long").rstrip() + ",\n" + ",\n".join(parts)
        + ",\nnamed AS (SELECT lhs AS k, y, string_agg(it.attr || '=' || it.value, ' & ' ORDER BY it.id) AS lhs FROM "
        "(SELECT lhs, y, unnest(lhs) AS x FROM mi0) JOIN it ON it.id = x GROUP BY 1, 2) "
        "SELECT named.lhs, c.attr || '=' || c.value AS rhs, CAST(len(mi0.lhs) + 1 AS INTEGER) AS level, n_x, n_xy FROM mi0 "
        "JOIN named ON named.k = mi0.lhs AND named.y = mi0.y JOIN it c ON c.id = mi0.y, tot "
        "WHERE n_xy = n_x OR (1 - c.n * 1.0 / t) / (1 - n_xy * 1.0 / n_x) >= 5"
    )


@query("lattice_rules", _lattice_sql())
def lattice_rules(spark: SparkSession, d: str) -> DataFrame:
    """The level-wise baseline to level 4 on all twelve attributes."""
    rules = lattice.lattice_discover(W.flat12(spark, d), 0.03, 5.0, 0.05)
    return rules.select(text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), "level", "n_x", "n_xy")


@query(
    "fd_error",
    with_(
        "SELECT sum(n) AS n, sum(k) AS kept, round(1 - sum(k) * 1.0 / sum(n), 6) AS error FROM (SELECT sum(c)::BIGINT AS n, max(c) AS k FROM ("
        "SELECT nation, region, count(*) AS c FROM dirty GROUP BY nation, region) GROUP BY nation)",
        "dirty",
    ).replace("sum(n) AS n, sum(k) AS kept", "CAST(sum(n) AS BIGINT) AS n, CAST(sum(k) AS BIGINT) AS kept"),
)
def fd_error(spark: SparkSession, d: str) -> DataFrame:
    return alternatives.fd_error(_dirty(spark, d)[0], ["nation"], "region")


@query(
    "association_pairs",
    with_(
        "SELECT a.attr || '=' || a.value AS lhs, b.attr || '=' || b.value AS rhs, n.n AS n_x, count(*) AS n_xy FROM cnrlong a "
        "JOIN cnrlong b ON a.row_id = b.row_id AND a.attr <> b.attr JOIN (SELECT attr, value, count(*) AS n FROM cnrlong GROUP BY attr, value) n "
        "ON n.attr = a.attr AND n.value = a.value GROUP BY 1, 2, 3 HAVING count(*) >= 0.03 * (SELECT count(*) FROM cnr) AND count(*) >= 0.5 * n.n",
        "cnrlong",
    ),
)
def association_pairs(spark: SparkSession, d: str) -> DataFrame:
    return alternatives.association_pairs(customers(spark, d), 0.03, 0.5)


_GROWTH_ATTRS = ("nation", "nationkey", "region", "segment")


def _growth_sql() -> str:
    """Antecedents of one to three conditions in every attribute, one consequent each."""
    from itertools import combinations as subsets

    parts = []
    for k in range(1, 4):
        for lhs in subsets(_GROWTH_ATTRS, k):
            for rhs in _GROWTH_ATTRS:
                if rhs not in lhs:
                    keys = ", ".join(lhs)
                    text = " || ' & ' || ".join(f"'{a}=' || {a}" for a in lhs)
                    parts.append(
                        f"SELECT {text} AS lhs, '{rhs}=' || {rhs} AS rhs, round(n * 1.0 / m, 6) AS confidence FROM (SELECT {keys}, {rhs}, "
                        f"count(*) AS n, sum(count(*)) OVER (PARTITION BY {keys}) AS m FROM cnr GROUP BY {keys}, {rhs}) "
                        "WHERE n >= 0.03 * (SELECT count(*) FROM cnr) AND n >= 0.9 * m"
                    )
    return with_(" UNION ALL ".join(parts), "cnr")


@query("association_rules_growth", _growth_sql())
def association_rules_growth(spark: SparkSession, d: str) -> DataFrame:
    found = alternatives.association_rules(customers(spark, d), 0.03, 0.9)
    return found.select(
        F.array_join(F.array_sort("antecedent"), " & ").alias("lhs"), F.col("consequent")[0].alias("rhs"), F.round("confidence", 6).alias("confidence")
    )


@query(
    "tableau_for_fd",
    "SELECT bucket, source AS rhs_value, count(*) AS n_x, count(*) AS n_xy FROM (SELECT CAST(doc_id % 20 AS VARCHAR) AS bucket, source "
    "FROM documents) GROUP BY bucket, source HAVING count(*) >= 0.03 * (SELECT count(*) FROM documents)",
)
def tableau_for_fd(spark: SparkSession, d: str) -> DataFrame:
    return alternatives.tableau_for_fd(W.doc_source(spark, d), ["bucket"], "source", 0.03, 0.95)


@query(
    "exhaustive_rules_cube",
    with_(
        "SELECT 'nation=' || nation || ' & segment=' || segment AS lhs, 'region=' || region AS rhs, count(*) AS n_xy FROM cnr GROUP BY nation, segment, region "
        "UNION ALL SELECT 'nation=' || nation, 'region=' || region, count(*) FROM cnr GROUP BY nation, region "
        "UNION ALL SELECT 'segment=' || segment, 'region=' || region, count(*) FROM cnr GROUP BY segment, region",
        "cnr",
    ),
)
def exhaustive_rules_cube(spark: SparkSession, d: str) -> DataFrame:
    found = alternatives.exhaustive_rules(customers(spark, d), ["nation", "segment"], "region")
    return found.select(text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), "n_xy")


