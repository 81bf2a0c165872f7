"""Relations of the experiments, built from the given tables.

``flat12`` stands for the narrow relation of the experiments, ``wide41`` and
``wide102`` for the wider ones.  ``FLAT12_SQL`` says the same as ``flat12`` in
SQL.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.functions.symbols import bucketize
from condrules.sources.io import table

FLAT12 = [
    "c_nation", "c_nationkey", "c_region", "s_nation", "s_region", "c_mktsegment", "o_orderstatus", "o_orderpriority",
    "l_returnflag", "l_linestatus", "ship_year", "ship_quarter",
]
_LINE_KEY = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]

FLAT12_SQL = """
w3 AS (
  SELECT CAST('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate::DATE,
      round(l_extendedprice * 100)::BIGINT)), 1, 15) AS BIGINT) AS row_id,
    cn.n_name AS c_nation, CAST(cn.n_nationkey AS VARCHAR) AS c_nationkey, cr.r_name AS c_region,
    sn.n_name AS s_nation, sr.r_name AS s_region, c_mktsegment, o_orderstatus, o_orderpriority, l_returnflag,
    l_linestatus, CAST(year(l_shipdate) AS VARCHAR) AS ship_year,
    CAST(year(l_shipdate) AS VARCHAR) || 'Q' || CAST(quarter(l_shipdate) AS VARCHAR) AS ship_quarter
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
    JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
    JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey
    JOIN region sr ON sn.n_regionkey = sr.r_regionkey)
"""


def _places(spark: SparkSession, sf_dir: str, side: str) -> DataFrame:
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return nation.join(F.broadcast(region), nation["n_regionkey"] == region["r_regionkey"]).select(
        F.col("n_nationkey").alias(f"{side}_key"),
        F.col("n_name").alias(f"{side}_nation"),
        F.col("r_name").alias(f"{side}_region"),
        F.col("n_regionkey").cast("string").alias(f"{side}_regionkey"),
    )


def star(spark: SparkSession, sf_dir: str, part: bool = False, below: int | None = None) -> DataFrame:
    """Lines with their order, customer, supplier and places; ``below`` bounds order keys."""
    line, order = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    if below is not None:
        line, order = line.where(F.col("l_orderkey") < below), order.where(F.col("o_orderkey") < below)
    df = line.join(order, line["l_orderkey"] == order["o_orderkey"])
    df = df.join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    df = df.join(table(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    df = df.join(F.broadcast(_places(spark, sf_dir, "c")), F.col("c_nationkey") == F.col("c_key"))
    df = df.join(F.broadcast(_places(spark, sf_dir, "s")), F.col("s_nationkey") == F.col("s_key"))
    if part:
        df = df.join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return df


def _flat_columns() -> list[Column]:
    year = F.year("l_shipdate").cast("string")
    return [
        "c_nation", F.col("c_nationkey").cast("string").alias("c_nationkey"), "c_region", "s_nation", "s_region",
        "c_mktsegment", "o_orderstatus", "o_orderpriority", "l_returnflag", "l_linestatus", year.alias("ship_year"),
        F.concat(year, F.lit("Q"), F.quarter("l_shipdate").cast("string")).alias("ship_quarter"),
    ]


def _line_key() -> list[Column]:
    """What tells one line from all others."""
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    return [*[F.col(c) for c in _LINE_KEY], F.to_date("l_shipdate").cast("string"), cents]


def _row_id() -> Column:
    """A number of 60 bits from a line's key: no order, no shuffle, the same in other engines."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *_line_key())), 1, 15), 16, 10).cast("long").alias("row_id")


def flat12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``row_id`` and twelve attributes of every line."""
    return star(spark, sf_dir).select(_row_id(), *_flat_columns())


def _digit_hash(*cols) -> Column:
    """A number of 32 bits from the md5 of some columns; the same in other engines."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *cols)), 1, 8), 16, 10).cast("long")


def _wide_columns() -> list[Column]:
    """The 29 further columns of ``wide41``."""
    year, odate, sdate = lambda c: F.year(c).cast("string"), F.col("o_orderdate"), F.col("l_shipdate")
    words = F.split("p_name", " ")
    lane = F.pmod(_digit_hash("c_region", "s_region"), F.lit(25))
    fixed = F.concat(F.lit("lane"), F.pmod(lane, F.lit(4)).cast("string"))
    loose = F.concat(F.lit("lane"), F.pmod(_digit_hash(*_line_key()), F.lit(4)).cast("string"))
    return [
        year(odate).alias("order_year"),
        F.concat(year(odate), F.lit("Q"), F.quarter(odate).cast("string")).alias("order_quarter"),
        F.month(odate).cast("string").alias("order_month"), F.dayofweek(odate).cast("string").alias("order_weekday"),
        F.month(sdate).cast("string").alias("ship_month"), F.dayofweek(sdate).cast("string").alias("ship_weekday"),
        F.col("p_brand").alias("p_brand"), F.col("p_type").alias("p_type"), words[0].alias("p_colour"),
        F.element_at(words, -1).alias("p_noun"), bucketize(F.col("p_size"), 10).alias("size_band"),
        bucketize(F.col("l_extendedprice"), 10000).alias("price_band"),
        bucketize(F.col("l_quantity"), 10).alias("quantity_band"),
        F.round(F.col("l_discount") * 100).cast("int").cast("string").alias("discount"),
        F.round(F.col("l_tax") * 100).cast("int").cast("string").alias("tax"),
        F.col("s_nationkey").cast("string").alias("s_nationkey_text"), F.col("c_regionkey"), F.col("s_regionkey"),
        F.when(F.col("c_acctbal") < 0, "minus").otherwise("plus").alias("c_sign"),
        bucketize(F.col("c_acctbal"), 2500).alias("c_balance"),
        F.when(F.col("s_acctbal") < 0, "minus").otherwise("plus").alias("s_sign"),
        bucketize(F.col("s_acctbal"), 2500).alias("s_balance"),
        bucketize(F.col("o_totalprice"), 100000).alias("total_band"), F.col("l_linenumber").cast("string").alias("line"),
        F.regexp_extract("p_brand", r"(\d+)", 1).alias("brand_number"),
        F.substring("o_orderpriority", 1, 1).alias("priority_digit"),
        F.pmod("l_suppkey", F.lit(10)).cast("string").alias("s_bucket"),
        F.pmod("o_custkey", F.lit(10)).cast("string").alias("c_bucket"),
        F.when(lane < 6, fixed).otherwise(loose).alias("ship_lane"),
    ]


def _bound(spark: SparkSession, sf_dir: str, rows: int | None) -> int | None:
    """The order key below which about ``rows`` lines lie; none for the whole relation."""
    if rows is None:
        return None
    line = table(spark, sf_dir, "lineitem")
    stats = line.agg(F.count(F.lit(1)).alias("n"), F.max("l_orderkey").alias("top")).first()
    return max(2, round(rows * stats["top"] / stats["n"]))


def wide41(spark: SparkSession, sf_dir: str, rows: int | None = None) -> DataFrame:
    """``row_id`` and 41 attributes of every line, or of about ``rows`` lines."""
    base = star(spark, sf_dir, part=True, below=_bound(spark, sf_dir, rows))
    return base.select(_row_id(), *_flat_columns(), *_wide_columns())


def _copy(attr: str, percent: int) -> Column:
    """An attribute of which some values are swapped for a mark, by hash."""
    draw = F.pmod(_digit_hash(F.lit(f"{attr}/{percent}"), F.col("row_id").cast("string")), F.lit(100))
    return F.when(draw < percent, F.concat(F.lit("x"), F.pmod(draw, F.lit(5)).cast("string"))).otherwise(F.col(attr)).alias(
        f"copy_{percent}_of_{attr}"
    )


_COPIED = [*FLAT12, "ship_lane"]


def wide102(spark: SparkSession, sf_dir: str, rows: int | None = None) -> DataFrame:
    """``row_id`` and 102 attributes: wide41, finer dates, more bands and noisy copies."""
    base = star(spark, sf_dir, part=True, below=_bound(spark, sf_dir, rows))
    dates = []
    for name, c in (("order", F.col("o_orderdate")), ("ship", F.col("l_shipdate"))):
        year = F.year(c).cast("string")
        dates += [
            F.weekofyear(c).cast("string").alias(f"{name}_week"), F.dayofmonth(c).cast("string").alias(f"{name}_day"),
            F.concat(year, F.lit("H"), F.ceil(F.quarter(c) / 2).cast("string")).alias(f"{name}_half"),
            F.date_format(c, "yyyy-MM").alias(f"{name}_yearmonth"),
        ]
    widths = {
        "l_quantity": (5, 25), "p_retailprice": (100, 500), "l_extendedprice": (5000, 25000), "o_totalprice": (50000, 200000),
        "c_acctbal": (1000, 5000), "s_acctbal": (1000, 5000), "p_size": (5, 25),
    }
    bands = [bucketize(F.col(c), w).alias(f"{c}_{w}") for c, ws in widths.items() for w in ws]
    wide = base.select(_row_id(), *_flat_columns(), *_wide_columns(), *dates, *bands)
    return wide.select("*", *[_copy(a, p) for a in _COPIED for p in (1, 5, 10)])


# ---- relations from the text and event tables -------------------------------


def page_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scheme, top-level domain, and language by URL and by the page itself."""
    return table(spark, sf_dir, "pages").select(
        F.col("page_id").alias("row_id"),
        F.regexp_extract("url", r"^(\w+):", 1).alias("scheme"),
        F.regexp_extract("url", r"^\w+://[^/]*\.(\w+)/", 1).alias("tld"),
        F.regexp_extract("url", r"/(en|fr|de|es)/", 1).alias("url_lang"),
        F.regexp_extract("html", r'<html lang="(\w+)"', 1).alias("html_lang"),
    )


def turn_role(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Role of a turn, its parity, and whether the conversation opens with a system turn."""
    turns = table(spark, sf_dir, "conversations")
    opening = turns.groupBy("conv_id").agg(F.min_by("role", "turn").alias("first"))
    return turns.join(opening, "conv_id").select(
        (F.col("conv_id") * 10000 + F.col("turn")).alias("row_id"),
        F.when(F.pmod("turn", F.lit(2)) == 0, "even").otherwise("odd").alias("turn_parity"),
        F.when(F.col("first") == "system", "yes").otherwise("no").alias("opens_with_system"),
        F.col("role"),
    )


def doc_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Source and number bucket of documents; labels are missing for many."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return docs.join(labels, "doc_id", "left").select(
        F.col("doc_id").alias("row_id"),
        F.pmod("doc_id", F.lit(20)).cast("string").alias("bucket"),
        "source",
        "lang",
        bucketize(F.col("n_chars"), 1000).alias("size_band"),
        F.col("quality").cast("string").alias("quality"),
        F.col("toxic").cast("string").alias("toxic"),
    )


def event_symbols(events: DataFrame) -> DataFrame:
    """Symbols of events; ``channel`` follows the type but for 5 % of the rows."""
    draw = F.pmod(_digit_hash(F.lit("channel"), F.col("event_id").cast("string")), F.lit(100))
    return events.select(
        F.col("event_id").alias("row_id"), "ts", "user_id", "event_type",
        F.hour("ts").cast("string").alias("hour"),
        F.dayofweek("ts").cast("string").alias("weekday"),
        bucketize(F.get_json_object("props", "$.k").cast("double"), 10).alias("k_band"),
        bucketize(F.col("value"), 50).alias("value_band"),
        F.when(draw < 5, "other").otherwise(F.concat(F.lit("via-"), F.col("event_type"))).alias("channel"),
    )


def worked_example(spark: SparkSession) -> DataFrame:
    """The worked example's eight rows, names replaced and numbers as they are."""
    # The rows that the example's figures follow from.
    rows = [
        (1, "GOV", "CITY_A", "6", "AG_A", "CODE_A", "PELL", "84.063"),
        (2, "GOV", "CITY_A", "8", "AG_B", "CODE_B", "HWY", "20.205"),
        (3, "GOV", "CITY_A", "8", "AG_B", "CODE_B", "HWY", "20.205"),
        (4, "FP", "CITY_A", "8", "AG_C", "CODE_C", "PUBH", "14.885"),
        (5, "HE", "CITY_B", "15", "AG_A", "CODE_A", "PELL", "84.063"),
        (6, "HE", "CITY_B", "15", "AG_A", "CODE_A", "WORK", "84.033"),
        (7, "FP", "CITY_C", "13", "AG_C", "CODE_C", "SEC8", "14.317"),
        (8, "FP", "CITY_C", "13", "AG_C", "CODE_C", "SEC8", "14.317"),
    ]
    names = "row_id long, category string, city string, district string, agency string, agency_code string, program string, cfda string"
    return spark.createDataFrame(rows, names)
