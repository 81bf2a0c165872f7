"""Attribute values as symbols: canonical text of any column."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def bucketize(col: Column, width: float, digits: int = 0) -> Column:
    """Lower bound of the bucket of ``width`` that a number falls into, as text."""
    low = F.floor(col / F.lit(width)) * F.lit(width)
    return low.cast("long").cast("string") if not digits else F.format_number(low, digits)


def json_symbol(col: Column, path: str) -> Column:
    return F.get_json_object(col, path)


def encode_symbols(df: DataFrame, columns: list[str] | None = None, keep: list[str] = ()) -> DataFrame:
    """Every column as canonical text; floating and nested columns are refused."""
    out = [F.col(f"`{c}`") for c in keep]
    for field in df.schema.fields:
        if field.name in keep or (columns is not None and field.name not in columns):
            continue
        kind, col = field.dataType, F.col(f"`{field.name}`")
        if isinstance(kind, T.StringType):
            out.append(F.trim(col).alias(field.name))
        elif isinstance(kind, (T.IntegralType, T.BooleanType, T.DateType, T.DecimalType)):
            out.append(col.cast("string").alias(field.name))
        elif isinstance(kind, T.TimestampType):
            out.append(F.date_format(col, "yyyy-MM-dd").alias(field.name))
        elif isinstance(kind, T.DayTimeIntervalType):
            out.append(F.extract(F.lit("DAY"), col).cast("string").alias(field.name))
        else:
            raise TypeError(f"{field.name}: {kind.simpleString()} has no symbols; derive some first")
    return df.select(*out)
