"""Queries of the surrounding operators: sources, joins, aggregates, windows, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from condrules.functions import sqlfuncs
from condrules.functions.symbols import bucketize, json_symbol
from condrules.operators import stats
from condrules.operators.detect import detect
from condrules.operators.settle import settled, shared_folder
from condrules.params import INCONSISTENCY_BY_RATE, PRESETS
from condrules.plans import catalog, evaluate, experiments, export, tool
from condrules.plans.discover import discover, discover_variants, discover_waves, run_metrics
from condrules.queries import core
from condrules.queries.core import customers, query
from condrules.queries.sql import with_
from condrules.schema import ITEM, item, one_text, text_of
from condrules.sources import workloads as W
from condrules.sources.io import read_csv, table
from condrules.streaming import monitor

QUERIES = core.QUERIES


def _scratch(spark: SparkSession, tag: str) -> str:
    """A new path in the folder that driver and executors share."""
    return f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"


def _nation_rules(spark: SparkSession, d: str) -> DataFrame:
    """``nation = a -> region = b`` for every nation, from the tables themselves."""
    base = W._places(spark, d, "c")
    lhs = F.array(item(F.lit("nation"), F.col("c_nation")))
    rules = base.select(lhs.alias("lhs"), item(F.lit("region"), F.col("c_region")).alias("rhs"))
    text = F.concat(text_of(F.col("lhs")), F.lit("->"), one_text(F.col("rhs")))
    return rules.select(text.alias("rule_id"), "lhs", "rhs")


_NAT = "nat AS (SELECT n_name AS nation, r_name AS region FROM nation JOIN region ON n_regionkey = r_regionkey)"


# ---- sources and sinks ------------------------------------------------------


@query("scan_csv_roundtrip", "SELECT n_nationkey, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def scan_csv_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    joined = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    path = _scratch(spark, "csv")
    joined.select("n_nationkey", "n_name", "r_name").write.option("header", True).csv(path)
    return read_csv(spark, path, "n_nationkey int, n_name string, r_name string")


@query(
    "export_sql_text",
    f"WITH {_NAT} SELECT 'nation=' || nation || '->region=' || region AS rule_id, 'SELECT \"row_id\" FROM t WHERE \"nation\" = ''' || nation "
    "|| ''' AND (\"region\" IS NULL OR \"region\" <> ''' || region || ''')' AS statement FROM nat",
)
def export_sql_text(spark: SparkSession, d: str) -> DataFrame:
    rules = _nation_rules(spark, d).orderBy("rule_id")
    ids = [r["rule_id"] for r in rules.select("rule_id").limit(export.MOST).collect()]
    return spark.createDataFrame(list(zip(ids, export.export_sql(rules, "t"))), "rule_id string, statement string")


@query("export_sql_runs", with_(core._VIOLATED.replace("SELECT row_id, 'nation=' ||", "SELECT row_id FROM (SELECT row_id, 'nation=' ||") + ")", "dirty", "cnr"))
def export_sql_runs(spark: SparkSession, d: str) -> DataFrame:
    """The exported statements, run by Spark on the corrupted relation."""
    dirty, _ = evaluate.inject_inconsistencies(customers(spark, d), 0.3)
    view = f"exported_{uuid.uuid4().hex}"
    dirty.createOrReplaceTempView(view)
    return spark.sql(" UNION ALL ".join(f"({s})" for s in export.export_sql(_nation_rules(spark, d), view, "spark")))


@query("rule_folders", "SELECT 'nation -> region' AS folder, count(*) AS n_rules, CAST(1 AS BIGINT) AS n_accepted FROM nation")
def rule_folders(spark: SparkSession, d: str) -> DataFrame:
    book = catalog.new_catalog(_nation_rules(spark, d))
    return catalog.folders(catalog.decide(book, ["nation=NATION_1->region=AMERICA"], "accepted"))


# ---- projection and filters -------------------------------------------------


@query(
    "project_symbols",
    "SELECT event_id, event_type, CAST(hour(ts) AS VARCHAR) AS hour, CAST(CAST(floor(value / 50) * 50 AS BIGINT) AS VARCHAR) AS value_band, "
    "CAST(CAST(floor(CAST(json_extract_string(props, '$.k') AS DOUBLE) / 10) * 10 AS BIGINT) AS VARCHAR) AS k_band FROM events",
)
def project_symbols(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select(
        "event_id", "event_type", F.hour("ts").cast("string").alias("hour"), bucketize(F.col("value"), 50).alias("value_band"),
        bucketize(json_symbol(F.col("props"), "$.k").cast("double"), 10).alias("k_band"),
    )


@query("filter_by_pattern", "SELECT p_partkey, p_brand FROM part WHERE p_brand = (SELECT min(p_brand) FROM part) AND p_size <= 10")
def filter_by_pattern(spark: SparkSession, d: str) -> DataFrame:
    part = table(spark, d, "part")
    brand = part.agg(F.min("p_brand")).first()[0]
    return part.where(F.col("p_brand").eqNullSafe(brand) & (F.col("p_size") <= 10)).select("p_partkey", "p_brand")


# ---- joins ------------------------------------------------------------------


@query("join_broadcast_rules", with_(core._VIOLATED, "dirty", "cnr"))
def join_broadcast_rules(spark: SparkSession, d: str) -> DataFrame:
    dirty, _ = evaluate.inject_inconsistencies(customers(spark, d), 0.3)
    found = detect(dirty, _nation_rules(spark, d))
    return found.select("row_id", F.regexp_replace("rule_id", "->", " -> ").alias("rule"), "observed", "expected")


@query("join_semi_frequent", with_("SELECT row_id FROM w3 WHERE c_nation IN (SELECT value FROM freq WHERE attr = 'c_nation')", "freq"))
def join_semi_frequent(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    frequent = stats.frequent_values(rel, 0.03, ["c_nation"]).select(F.col("value").alias("c_nation"))
    return rel.join(F.broadcast(frequent), "c_nation", "left_semi").select("row_id")


@query("join_anti_new_rules", f"WITH {_NAT} SELECT 'nation=' || nation || '->region=' || region AS rule_id FROM nat WHERE region <> 'ASIA'")
def join_anti_new_rules(spark: SparkSession, d: str) -> DataFrame:
    rules = _nation_rules(spark, d)
    known = rules.where("rhs.value = 'ASIA'").select("rule_id")
    return rules.join(known, "rule_id", "left_anti").select("rule_id")


@query("join_range_pairs", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND b.n_nationkey <= a.n_nationkey + 3")
def join_range_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Keys at most three apart: buckets of three, joined with their own and the next."""
    a = table(spark, d, "nation").select(F.col("n_nationkey").alias("i"), F.col("n_name").alias("a"))
    left = a.withColumn("k", F.explode(F.array(F.floor(F.col("i") / 3), F.floor(F.col("i") / 3) + 1)))
    right = a.select(F.col("i").alias("j"), F.col("a").alias("b"), F.floor(F.col("i") / 3).alias("k"))
    return left.join(right, "k").where("i < j AND j <= i + 3").select("a", "b")


_VERSIONS = [(1, "2024-01-01 00:00:00"), (2, "2024-01-08 12:00:00"), (3, "2024-01-20 06:30:00")]


def _versions(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(_VERSIONS, "version int, since string").select("version", F.to_timestamp("since").alias("since"))


@query(
    "join_asof_rule_version",
    "SELECT event_id, CASE WHEN ts >= TIMESTAMP '2024-01-20 06:30:00' THEN 3 WHEN ts >= TIMESTAMP '2024-01-08 12:00:00' THEN 2 ELSE 1 END AS version FROM events",
)
def join_asof_rule_version(spark: SparkSession, d: str) -> DataFrame:
    """The rule version in force at an event: events and versions in one sorted
    sequence per day bucket, so no event meets every version."""
    versions = _versions(spark)
    spans = versions.withColumn("until", F.lead("since").over(Window.orderBy("since")))
    days = F.explode(
        F.sequence(F.to_date("since"), F.to_date(F.coalesce("until", F.col("since") + F.expr("INTERVAL 60 DAYS"))), F.expr("INTERVAL 1 DAY"))
    )
    bucketed = spans.select("version", "since", "until", days.alias("day"))
    events = table(spark, d, "events").select("event_id", "ts", F.to_date("ts").alias("day"))
    in_force = (F.col("ts") >= F.col("since")) & (F.col("until").isNull() | (F.col("ts") < F.col("until")))
    return events.join(F.broadcast(bucketed), "day").where(in_force).select("event_id", "version")


@query(
    "join_interval_violations",
    "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' "
    "AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 10 MINUTE",
)
def join_interval_violations(spark: SparkSession, d: str) -> DataFrame:
    events = table(spark, d, "events")
    a = events.where("event_type = 'error'").select("user_id", F.col("event_id").alias("first"), F.col("ts").alias("t"))
    b = events.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("second"), "ts")
    near = F.expr("ts BETWEEN t AND t + INTERVAL 10 MINUTES")
    return a.join(b, "user_id").where(near).select("first", "second")


@query(
    "join_full_rule_diff",
    f"WITH {_NAT}, a AS (SELECT nation FROM nat WHERE region <> 'ASIA'), b AS (SELECT nation FROM nat WHERE region <> 'AFRICA') "
    "SELECT coalesce(a.nation, b.nation) AS nation, CASE WHEN b.nation IS NULL THEN 'removed' WHEN a.nation IS NULL THEN 'added' ELSE 'same' END AS change "
    "FROM a FULL JOIN b ON a.nation = b.nation",
)
def join_full_rule_diff(spark: SparkSession, d: str) -> DataFrame:
    rules = _nation_rules(spark, d).select(F.col("lhs")[0]["value"].alias("nation"), F.col("rhs.value").alias("region"))
    a = rules.where("region <> 'ASIA'").select("nation", F.lit(1).alias("x"))
    b = rules.where("region <> 'AFRICA'").select("nation", F.lit(1).alias("y"))
    change = F.when(F.col("y").isNull(), "removed").when(F.col("x").isNull(), "added").otherwise("same")
    return a.join(b, "nation", "full").select("nation", change.alias("change"))


# ---- aggregates -------------------------------------------------------------


@query("agg_domain_sizes", with_("SELECT attr, count(DISTINCT value) AS n_values FROM long GROUP BY attr", "long"))
def agg_domain_sizes(spark: SparkSession, d: str) -> DataFrame:
    return stats.value_counts(W.flat12(spark, d)).groupBy("attr").agg(F.count(F.lit(1)).alias("n_values"))


@query("agg_domain_sizes_approx")
def agg_domain_sizes_approx(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    return rel.agg(*[F.approx_count_distinct(a).alias(a) for a in W.FLAT12])


@query(
    "agg_grouping_sets",
    with_("SELECT c_region, l_returnflag, count(*) AS n FROM w3 GROUP BY GROUPING SETS ((c_region, l_returnflag), (c_region), ())", "w3"),
)
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    rel = W.flat12(spark, d)
    sets = [[F.col("c_region"), F.col("l_returnflag")], [F.col("c_region")], []]
    return rel.groupingSets(sets, "c_region", "l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("agg_rollup_geo", with_("SELECT region, nation, count(*) AS n FROM cnr GROUP BY ROLLUP (region, nation)", "cnr"))
def agg_rollup_geo(spark: SparkSession, d: str) -> DataFrame:
    return customers(spark, d).rollup("region", "nation").agg(F.count(F.lit(1)).alias("n"))


@query("agg_cube_patterns", with_("SELECT region, segment, count(*) AS n FROM cnr GROUP BY CUBE (region, segment)", "cnr"))
def agg_cube_patterns(spark: SparkSession, d: str) -> DataFrame:
    return customers(spark, d).cube("region", "segment").agg(F.count(F.lit(1)).alias("n"))


@query(
    "agg_majority_value",
    with_(
        "SELECT nation, region AS majority, c AS votes FROM (SELECT nation, region, count(*) AS c, row_number() OVER (PARTITION BY nation "
        "ORDER BY count(*) DESC, region DESC) AS r FROM dirty GROUP BY nation, region) WHERE r = 1",
        "dirty",
    ),
)
def agg_majority_value(spark: SparkSession, d: str) -> DataFrame:
    dirty, _ = evaluate.inject_inconsistencies(customers(spark, d), 0.3)
    counts = dirty.groupBy("nation", "region").agg(F.count(F.lit(1)).alias("c"))
    best = counts.groupBy("nation").agg(F.max(F.struct("c", "region")).alias("top"))
    return best.select("nation", F.col("top.region").alias("majority"), F.col("top.c").alias("votes"))


@query("agg_price_percentiles", "SELECT p_brand, round(quantile_cont(p_retailprice, 0.5), 4) AS median, count(*) FILTER (p_size > 25) AS n_large FROM part GROUP BY p_brand")
def agg_price_percentiles(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").groupBy("p_brand").agg(
        F.round(F.percentile("p_retailprice", 0.5), 4).alias("median"), F.count_if(F.col("p_size") > 25).alias("n_large")
    )


# ---- windows, sorting, sets -------------------------------------------------

_COUNTS_BY = "SELECT nation, segment, count(*) AS n FROM cnr GROUP BY nation, segment"


def _by_nation(spark: SparkSession, d: str) -> DataFrame:
    return customers(spark, d).groupBy("nation", "segment").agg(F.count(F.lit(1)).alias("n"))


@query(
    "window_rank_rules",
    with_(
        "SELECT nation, segment, n, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY nation ORDER BY n DESC, segment) AS rn, "
        f"ntile(2) OVER (PARTITION BY nation ORDER BY n DESC, segment) AS half FROM ({_COUNTS_BY}) WINDOW w AS (PARTITION BY nation ORDER BY n DESC)",
        "cnr",
    ),
)
def window_rank_rules(spark: SparkSession, d: str) -> DataFrame:
    w, strict = Window.partitionBy("nation").orderBy(F.desc("n")), Window.partitionBy("nation").orderBy(F.desc("n"), "segment")
    to_long = lambda c, name: c.cast("long").alias(name)
    return _by_nation(spark, d).select(
        "nation", "segment", "n", to_long(F.rank().over(w), "r"), to_long(F.dense_rank().over(w), "dr"),
        to_long(F.row_number().over(strict), "rn"), to_long(F.ntile(2).over(strict), "half"),
    )


_DAILY = "SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS n, round(sum(value), 4) AS v FROM events GROUP BY 1, 2"


def _daily(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy(F.to_date("ts").alias("day"), "event_type").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("v")
    )


@query(
    "window_running_counts",
    f"SELECT day, event_type, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day) AS BIGINT) AS seen, first_value(n) OVER (PARTITION BY event_type ORDER BY day) AS first_n FROM ({_DAILY})",
)
def window_running_counts(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("event_type").orderBy("day")
    return _daily(spark, d).select("day", "event_type", F.sum("n").over(w).alias("seen"), F.first("n").over(w).alias("first_n"))


@query(
    "window_trailing_sd",
    f"SELECT day, event_type, round(stddev_pop(n) OVER w / avg(n) OVER w, 6) AS cv FROM ({_DAILY}) WINDOW w AS (PARTITION BY event_type ORDER BY day ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)",
)
def window_trailing_sd(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("event_type").orderBy("day").rowsBetween(-9, 0)
    cv = F.stddev_pop("n").over(w) / F.avg("n").over(w)
    return _daily(spark, d).select("day", "event_type", F.round(cv, 6).alias("cv"))


@query(
    "window_lag_score",
    f"SELECT day, event_type, n - lag(n) OVER w AS change, lead(n) OVER w AS next_n FROM ({_DAILY}) WINDOW w AS (PARTITION BY event_type ORDER BY day)",
)
def window_lag_score(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("event_type").orderBy("day")
    return _daily(spark, d).select(
        "day", "event_type", (F.col("n") - F.lag("n").over(w)).alias("change"), F.lead("n").over(w).alias("next_n")
    )


@query("topk_rules", with_(f"SELECT nation, segment, n FROM ({_COUNTS_BY}) ORDER BY n DESC, nation, segment LIMIT 10", "cnr"))
def topk_rules(spark: SparkSession, d: str) -> DataFrame:
    return _by_nation(spark, d).orderBy(F.desc("n"), "nation", "segment").limit(10)


@query(
    "topk_per_consequent",
    with_(f"SELECT nation, segment, n FROM (SELECT *, row_number() OVER (PARTITION BY nation ORDER BY n DESC, segment) AS r FROM ({_COUNTS_BY})) WHERE r <= 2", "cnr"),
)
def topk_per_consequent(spark: SparkSession, d: str) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("nation").orderBy(F.desc("n"), "segment"))
    return _by_nation(spark, d).withColumn("r", rank).where("r <= 2").drop("r")


def _halves(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    rel = customers(spark, d)
    pairs = lambda df: df.groupBy("nation", "segment").agg(F.count(F.lit(1)).alias("n")).where("n >= 6").select("nation", "segment")
    return pairs(rel.where("row_id % 2 = 0")), pairs(rel.where("row_id % 2 = 1"))


_HALF = "SELECT nation, segment FROM cnr WHERE row_id % 2 = {k} GROUP BY nation, segment HAVING count(*) >= 6"


@query("setop_common_rules", with_(f"({_HALF.format(k=0)}) INTERSECT ({_HALF.format(k=1)})", "cnr"))
def setop_common_rules(spark: SparkSession, d: str) -> DataFrame:
    a, b = _halves(spark, d)
    return a.intersect(b)


@query("setop_new_rules", with_(f"({_HALF.format(k=0)}) EXCEPT ALL ({_HALF.format(k=1)})", "cnr"))
def setop_new_rules(spark: SparkSession, d: str) -> DataFrame:
    a, b = _halves(spark, d)
    return a.exceptAll(b)


@query("setop_union_all", with_(f"({_HALF.format(k=0)}) UNION ALL ({_HALF.format(k=1)})", "cnr"))
def setop_union_all(spark: SparkSession, d: str) -> DataFrame:
    a, b = _halves(spark, d)
    return a.unionByName(b)


# ---- functions --------------------------------------------------------------


@query(
    "fn_string",
    "SELECT p_partkey, lower(trim(p_name)) AS canon, regexp_replace(p_brand, '[^0-9]', '', 'g') AS digits, split_part(p_name, ' ', 1) AS first_word, "
    "md5(p_name) AS h, CAST(levenshtein(p_name, p_type) AS INTEGER) AS dist, p_brand || '/' || p_type AS joined FROM part",
)
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select(
        "p_partkey", F.lower(F.trim("p_name")).alias("canon"), F.regexp_replace("p_brand", "[^0-9]", "").alias("digits"),
        F.split("p_name", " ")[0].alias("first_word"), F.md5("p_name").alias("h"), F.levenshtein("p_name", "p_type").alias("dist"),
        F.concat_ws("/", "p_brand", "p_type").alias("joined"),
    )


@query(
    "fn_date",
    "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, "
    "CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS wd, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start, "
    "CAST(datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders",
)
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    c = F.col("o_orderdate")
    return table(spark, d, "orders").select(
        "o_orderkey", F.year(c).alias("y"), F.quarter(c).alias("q"), F.month(c).alias("m"), F.dayofweek(c).alias("wd"),
        F.to_date(F.date_trunc("month", c)).alias("month_start"), F.datediff(c, F.lit("1992-01-01").cast("date")).alias("days"),
    )


@query(
    "fn_math",
    "SELECT c_custkey, round(log2(abs(c_acctbal) + 1), 6) AS bits, round(sqrt(abs(c_acctbal)), 6) AS root, round(pow(c_nationkey + 1, 3), 6) AS cube, "
    "CAST(c_custkey % 7 AS BIGINT) AS m, CAST(('0x' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 8)) AS BIGINT) AS h FROM customer",
)
def fn_math(spark: SparkSession, d: str) -> DataFrame:
    bal = F.abs("c_acctbal")
    return table(spark, d, "customer").select(
        "c_custkey", F.round(F.log2(bal + 1), 6).alias("bits"), F.round(F.sqrt(bal), 6).alias("root"),
        F.round(F.pow(F.col("c_nationkey") + 1, F.lit(3)), 6).alias("cube"), F.pmod("c_custkey", F.lit(7)).cast("long").alias("m"),
        F.conv(F.substring(F.md5(F.col("c_custkey").cast("string")), 1, 8), 16, 10).cast("long").alias("h"),
    )


@query(
    "fn_array",
    "SELECT p_partkey, array_to_string(list_sort(w), ',') AS sorted, CAST(len(w) AS INTEGER) AS n, array_to_string(list_transform(w, lambda x: upper(x)), '|') AS loud, "
    "array_to_string(list_filter(w, lambda x: length(x) > 4), '|') AS long_words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS INTEGER) AS letters "
    "FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)",
)
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    w = F.split("p_name", " ")
    return table(spark, d, "part").select(
        "p_partkey", F.array_join(F.array_sort(w), ",").alias("sorted"), F.size(w).alias("n"), F.array_join(F.transform(w, F.upper), "|").alias("loud"),
        F.array_join(F.filter(w, lambda x: F.length(x) > 4), "|").alias("long_words"),
        F.aggregate(w, F.lit(0), lambda s, x: s + F.length(x)).alias("letters"),
    )


@query("fn_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS again FROM events")
def fn_json_props(spark: SparkSession, d: str) -> DataFrame:
    parsed = F.from_json("props", "k int")
    return table(spark, d, "events").select("event_id", parsed["k"].alias("k"), F.to_json(parsed).alias("again"))


@query("udaf_entropy", with_("SELECT attr, round(bits, 6) AS bits FROM ent", "ent"))
def udaf_entropy(spark: SparkSession, d: str) -> DataFrame:
    counts = stats.value_counts(W.flat12(spark, d))
    return counts.groupBy("attr").agg(sqlfuncs.entropy_bits("n").alias("bits")).select("attr", F.round("bits", 6).alias("bits"))


@query(
    "udtf_sub_patterns",
    with_(
        "SELECT DISTINCT region, segment, u.s AS sub, u.k AS size FROM cnr, LATERAL (VALUES ('region=' || region, 1), ('segment=' || segment, 1), "
        "('region=' || region || ' & segment=' || segment, 2)) u(s, k)",
        "cnr",
    ),
)
def udtf_sub_patterns(spark: SparkSession, d: str) -> DataFrame:
    spark.udtf.register("sub_patterns", sqlfuncs.sub_patterns())
    pairs = customers(spark, d).select("region", "segment").distinct()
    view = f"pairs_{uuid.uuid4().hex}"
    pairs.createOrReplaceTempView(view)
    return spark.sql(
        f"SELECT region, segment, p.sub, p.size FROM {view}, LATERAL sub_patterns(concat('region=', region, ' & segment=', segment)) p"
    )


@query("sql_functions", "SELECT n_nationkey, round((n_nationkey - 0.2 * 30) * (n_nationkey - 0.2 * 30) / 6 + (30 - n_nationkey - 24) * (30 - n_nationkey - 24) / 24.0, 6) AS chi2, round(0.8 / (1 - n_nationkey / 30.0), 6) AS conviction FROM nation")
def sql_functions(spark: SparkSession, d: str) -> DataFrame:
    sqlfuncs.register(spark)
    view = f"nation_{uuid.uuid4().hex}"
    table(spark, d, "nation").createOrReplaceTempView(view)
    return spark.sql(
        "SELECT n_nationkey, round(chi2_two_way(n_nationkey, 30 - n_nationkey, 0.2), 6) AS chi2, "
        f"round(conviction(n_nationkey / 30D, 0.2D), 6) AS conviction FROM {view}"
    )


# ---- streams ----------------------------------------------------------------


def _event_rules(spark: SparkSession) -> DataFrame:
    kinds = ["click", "view", "purchase", "error", "login", "signup", "search", "logout"]
    rows = [
        (f"type-{k}", [{"attr": "event_type", "value": k, "is_wild": False}], {"attr": "channel", "value": f"via-{k}", "is_wild": False})
        for k in kinds
    ]
    return spark.createDataFrame(rows, f"rule_id string, lhs array<{ITEM}>, rhs {ITEM}")


def _streamed(spark: SparkSession, d: str, build, mode: str = "complete") -> DataFrame:
    """A stream over the events file, run to its end; its result as a table."""
    path = f"{d}/events.parquet"
    schema: T.StructType = spark.read.parquet(path).schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet")
    events = source.parquet(path if _is_folder(spark, path) else f"{d}/events*.parquet")
    out = build(W.event_symbols(events))
    name = f"streamed_{uuid.uuid4().hex}"
    run = out.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", _scratch(spark, "stream"))
    run.trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _is_folder(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory()


_VIOL_EVENTS = (
    "v AS (SELECT event_id, ts, user_id, 'type-' || event_type AS rule_id FROM events WHERE "
    "CAST('0x' || substr(md5('channel|' || CAST(event_id AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 5)"
)


def _violations(spark: SparkSession):
    rules = _event_rules(spark)
    return lambda events: monitor.violation_stream(events, rules, ["ts", "user_id"])


@query(
    "stream_tumbling",
    f"WITH {_VIOL_EVENTS} SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS \"end\", rule_id, count(*) AS n FROM v GROUP BY 1, 2, 3",
)
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, lambda e: monitor.tumbling(_violations(spark)(e)))


@query(
    "stream_sliding",
    f"WITH {_VIOL_EVENTS} SELECT time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS start, time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE "
    "+ INTERVAL 1 HOUR AS \"end\", rule_id, count(*) AS n FROM v, range(4) r(k) GROUP BY 1, 2, 3",
)
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, lambda e: monitor.sliding(_violations(spark)(e)))


@query(
    "stream_session",
    f"WITH {_VIOL_EVENTS}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS new FROM v), "
    "s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT min(ts) AS start, max(ts) + INTERVAL 10 MINUTE AS \"end\", user_id, count(*) AS n FROM s GROUP BY user_id, k",
)
def stream_session(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, lambda e: monitor.sessions(_violations(spark)(e)))


@query("stream_violations", f"WITH {_VIOL_EVENTS} SELECT event_id AS row_id, rule_id FROM v")
def stream_violations(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, lambda e: _violations(spark)(e).select("row_id", "rule_id"), "append")


def _with_event_time(events: DataFrame) -> DataFrame:
    """Watermarks want a time with a zone: the session's."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


@query(
    "stream_once_per_row",
    f"WITH {_VIOL_EVENTS} SELECT event_id AS row_id, rule_id FROM v",
)
def stream_once_per_row(spark: SparkSession, d: str) -> DataFrame:
    """Violations that are delivered twice count once."""

    def twice(e: DataFrame) -> DataFrame:
        again = _with_event_time(e).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
        return monitor.once_per_row(_violations(spark)(again)).select("row_id", "rule_id")

    return _streamed(spark, d, twice, "append")


@query(
    "stream_pairs_within",
    f"WITH {_VIOL_EVENTS} SELECT a.user_id, a.rule_id AS rule_a, b.rule_id AS rule_b, a.ts AS ts_a, b.ts AS ts_b FROM v a JOIN v b "
    "ON a.user_id = b.user_id AND a.rule_id <> b.rule_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 600 MINUTE",
)
def stream_pairs_within(spark: SparkSession, d: str) -> DataFrame:
    """Violations of two rules by one user within ten hours: a stream-stream join."""
    found = lambda e: _violations(spark)(_with_event_time(e))
    pairs = _streamed(spark, d, lambda e: monitor.pairs_within(found(e), found(e), 600), "append")
    own = [F.col(c).cast("timestamp_ntz").alias(c) for c in ("ts_a", "ts_b")]
    return pairs.select("user_id", "rule_a", "rule_b", *own)


@query("stream_stateful_counters")
def stream_stateful_counters(spark: SparkSession, d: str) -> DataFrame:
    rules = _event_rules(spark)
    return _streamed(spark, d, lambda e: monitor.stateful_counters(e, rules, PRESETS["smoke"]), "append")


# ---- whole discoveries ------------------------------------------------------


#: The narrow relation's settings, the same at every size.
_NARROW = PRESETS["operations"]


def _final(rules: DataFrame) -> DataFrame:
    return rules.select(
        text_of(F.col("lhs")).alias("lhs"), one_text(F.col("rhs")).alias("rhs"), F.round("support", 6).alias("support"),
        F.round("confidence", 6).alias("confidence"), F.round("raw_confidence", 6).alias("raw_confidence"),
    )


@query("discover_main")
def discover_main(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.flat12(spark, d))
    return _final(discover(rel, _NARROW).rules)


@query("discover_nostable")
def discover_nostable(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.flat12(spark, d))
    return _final(discover(rel, _NARROW.but(stability_threshold=None)).rules)


@query("discover_live_conviction")
def discover_live_conviction(spark: SparkSession, d: str) -> DataFrame:
    """The final filter on counters that penalties have changed."""
    return _final(discover(settled(W.flat12(spark, d)), _NARROW.but(conviction_counts="live")).rules)


@query("discover_literal_generalization")
def discover_literal(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.flat12(spark, d))
    return _final(discover(rel, _NARROW.but(generalization="literal")).rules)


@query("discover_waves")
def discover_in_waves(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.flat12(spark, d))

    def keep(df: DataFrame) -> DataFrame:
        path = _scratch(spark, "wave")
        df.write.parquet(path)
        return spark.read.parquet(path)

    return _final(discover_waves(rel, _NARROW, wave=10, materialise=keep).rules)


@query("discover_turn_role")
def discover_turn_role(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.turn_role(spark, d))
    params = PRESETS["clean"].but(combo_size=3, min_strength=0.0, min_support=0.05, check_every=50)
    return _final(discover(rel, params).rules)


@query("discover_page_lang")
def discover_page_lang(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.page_lang(spark, d))
    params = PRESETS["clean"].but(combo_size=3, min_strength=0.1, min_support=0.05, check_every=25)
    return _final(discover(rel, params).rules)


@query("discover_doc_source")
def discover_doc_source(spark: SparkSession, d: str) -> DataFrame:
    rel = settled(W.doc_source(spark, d))
    params = PRESETS["clean"].but(combo_size=3, min_strength=0.1, min_support=0.03, check_every=100)
    return _final(discover(rel, params).rules)


@query("discover_wide41")
def discover_wide41(spark: SparkSession, d: str) -> DataFrame:
    """Rules of all lines over 41 attributes."""
    return _final(discover(settled(W.wide41(spark, d)), PRESETS["grants"]).rules)


def _pruned(spark: SparkSession, rel: DataFrame, preset: str) -> DataFrame:
    from math import comb

    from condrules.plans.discover import combinations_in_one_scan

    return evaluate.prune_report(combinations_in_one_scan(rel, PRESETS[preset]), comb(len(stats.attributes(rel)), 4))


@query("discover_wide41_combinations")
def discover_wide41_combinations(spark: SparkSession, d: str) -> DataFrame:
    return _pruned(spark, W.wide41(spark, d), "grants")


@query("discover_wide102_combinations")
def discover_wide102_combinations(spark: SparkSession, d: str) -> DataFrame:
    return _pruned(spark, W.wide102(spark, d), "manifest")


@query("discover_metrics")
def discover_metrics(spark: SparkSession, d: str) -> DataFrame:
    """What the main method looks at on the narrow relation."""
    return run_metrics(discover(settled(W.flat12(spark, d)), _NARROW))


# ---- experiments on the customers' relation ----------------------------------

_SMALL = PRESETS["smoke"].but(combo_size=3, min_support=0.02, check_every=50, min_strength=0.1)


@query("discover_ablations")
def discover_ablations(spark: SparkSession, d: str) -> DataFrame:
    """The method without one of its parts, on a tenth of wrong values: rules and their accuracy."""
    clean = settled(customers(spark, d))
    dirty, truth = evaluate.inject_inconsistencies(clean, 0.1)
    base = _SMALL.but(noise=0.1, max_inconsistency=0.025)
    changes = {
        "whole": {}, "k=1": {"top_k": 1}, "k=3": {"top_k": 3}, "no chi2": {"use_chi2": False}, "no penalty": {"use_penalty": False},
        "no early stop": {"stability_threshold": None}, "history not inherited": {"inherit_history": False},
        "literal generalisation": {"generalization": "literal"}, "not generalised": {"generalization": "none"},
    }
    found = discover_variants(dirty, {k: base.but(**c) for k, c in changes.items()})
    out = None
    for name, f in found.items():
        one = evaluate.score(detect(dirty, f.rules), truth).select("detected", "hits", "precision", "recall")
        one = one.join(f.rules.agg(F.count(F.lit(1)).alias("rules"))).select(F.lit(name).alias("variant"), "rules", "detected", "hits", "precision", "recall")
        out = one if out is None else out.unionByName(one)
    return out


def _folds(spark: SparkSession, d: str) -> DataFrame:
    """Ten folds of the customers' relation at one rate with all methods, run anew for each query."""
    rate = 0.1
    params = _SMALL.but(noise=rate, max_inconsistency=INCONSISTENCY_BY_RATE[rate])
    rows = evaluate.cross_validate(settled(customers(spark, d)), experiments.methods(params, rate, 3), rate)
    return settled(spark.createDataFrame(rows, evaluate.FOLD))


@query("experiment_accuracy")
def experiment_accuracy(spark: SparkSession, d: str) -> DataFrame:
    return _folds(spark, d).select("method", "rate", "fold", "precision", "recall", "n_rules")


@query("experiment_runtime")
def experiment_runtime(spark: SparkSession, d: str) -> DataFrame:
    return _folds(spark, d).select("method", "rate", "fold", F.round("seconds", 3).alias("seconds"))


@query("experiment_pruned")
def experiment_pruned(spark: SparkSession, d: str) -> DataFrame:
    return _folds(spark, d).groupBy("method", "rate").agg(F.avg("pruned").alias("pruned"), F.count(F.lit(1)).alias("folds"))


@query("experiment_significance")
def experiment_significance(spark: SparkSession, d: str) -> DataFrame:
    folds = _folds(spark, d)
    parts = [
        experiments.significance(folds, measure, "main", other).select(F.lit(measure).alias("measure"), F.lit(other).alias("against"), "*")
        for measure in ("precision", "recall") for other in ("level-wise", "no early stop")
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query("tool_flow")
def tool_flow(spark: SparkSession, d: str) -> DataFrame:
    """A file, its rules, a review that accepts exact ones, and the statements to deploy."""
    path = _scratch(spark, "tool")
    customers(spark, d).write.option("header", True).csv(path)
    accept = lambda proposed: proposed.where("rhs.attr = 'region' AND NOT rhs.is_wild")
    reviewed, statements = tool.rules_for(spark, path, "row_id", _SMALL, accept, name="customers")
    told = spark.createDataFrame([(s,) for s in statements], "statement string")
    return told.join(reviewed.groupBy().agg(F.count_if(F.col("status") == "accepted").alias("accepted"), F.count(F.lit(1)).alias("proposed")))
