"""Where relations come from and where rules go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from condrules.schema import text_of


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv(spark: SparkSession, path: str, schema: T.StructType | str | None = None) -> DataFrame:
    """A CSV file with a header; without a schema every column is text."""
    reader = spark.read.option("header", True)
    return reader.schema(schema).csv(path) if schema else reader.csv(path)


def read_jdbc(spark: SparkSession, url: str, relation: str, column: str, low: int, high: int, parts: int = 32, **options) -> DataFrame:
    """A database relation, read in ``parts`` ranges of a numeric column."""
    return spark.read.jdbc(url, relation, column=column, lowerBound=low, upperBound=high, numPartitions=parts, properties=options)


def read_stream(spark: SparkSession, path: str, schema: T.StructType | str, files_per_batch: int = 1) -> DataFrame:
    """New Parquet files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def open_relation(spark: SparkSession, source: str, kind: str = "parquet", columns: list[str] | None = None, **options) -> DataFrame:
    """A relation for discovery; the column list is pushed into the scan."""
    if kind == "csv":
        df = read_csv(spark, source, options.get("schema"))
    elif kind in ("parquet", "json", "orc"):
        df = spark.read.format(kind).load(source)
    elif kind == "table":
        df = spark.table(source)
    elif kind == "jdbc":
        df = read_jdbc(spark, source, **options)
    elif kind == "stream":
        df = read_stream(spark, source, **options)
    else:
        raise ValueError(f"unknown kind of source: {kind}")
    return df.select(*[F.col(f"`{c}`") for c in columns]) if columns else df


def write_rules(rules: DataFrame, path: str, kind: str = "parquet") -> None:
    """Rules by folder of their consequent's attribute; CSV gets them as text."""
    if kind == "csv":
        flat = rules.select("rule_id", text_of(F.col("lhs")).alias("lhs"), text_of(F.array("rhs")).alias("rhs"))
        flat.write.mode("overwrite").option("header", True).csv(path)
    else:
        rules.withColumn("rhs_attr", F.col("rhs.attr")).write.mode("overwrite").partitionBy("rhs_attr").format(kind).save(path)
