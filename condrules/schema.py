"""Rules as rows: their type, their key and their text."""

from __future__ import annotations

import hashlib
import json

from pyspark.sql import Column
from pyspark.sql import functions as F

ITEM = "struct<attr:string,value:string,is_wild:boolean>"
COUNTS = "struct<rc:bigint,ri:bigint,rv:bigint,penalised:bigint>"
RULE = (
    f"rule_id string, lhs array<{ITEM}>, rhs {ITEM}, combo_rank int, gen_no bigint, parent_id string, state string, "
    f"counts {COUNTS}, history array<double>, rows_seen bigint"
)
WILD = "_"
#: Stands for NULL where a symbol is needed in entropies.
MISSING = "∅"


def items_key(items: list[tuple[str, str]]) -> str:
    """Canonical text of conditions, sorted by attribute."""
    return json.dumps(sorted(items), ensure_ascii=False, separators=(",", ":"))


def rule_id(lhs: list[tuple[str, str]], rhs: tuple[str, str]) -> str:
    return hashlib.sha256(f"{items_key(lhs)}->{items_key([rhs])}".encode()).hexdigest()


def literal_list(values: list) -> Column:
    """A list of texts, or of lists of numbers, as one literal: folded when the plan is made."""
    kind = "array<string>"
    if values and isinstance(values[0], list):
        kind = "array<array<int>>"
    elif values and isinstance(values[0], int):
        kind = "array<bigint>"
    return F.from_json(F.lit(json.dumps(values)), kind)


def item(attr, value) -> Column:
    """One constant condition."""
    wild = F.lit(False)
    return F.struct(attr.alias("attr"), value.alias("value"), wild.alias("is_wild"))


def text_of(items: Column) -> Column:
    """``attr=value`` of an array of conditions, joined by `` & ``."""
    return F.array_join(F.transform(items, one_text), " & ")


def one_text(x: Column) -> Column:
    return F.concat(x["attr"], F.lit("="), F.when(x["is_wild"], F.lit(WILD)).otherwise(x["value"]))
