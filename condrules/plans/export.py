"""Accepted rules as SQL statements and as a plain rule file."""

from __future__ import annotations


from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rules that are written into statements; more should be joined, not spelled out.
MOST = 10_000


def _name(attr: str) -> str:
    return '"' + attr.replace('"', '""') + '"'


def _text(value: str) -> str:
    return "'" + value.replace("'", "''") + "'"


def statement(rule: dict, table: str, row_id: str = "row_id", quote=_name) -> str:
    """A query for the rows that violate one rule."""
    fixed = [x for x in rule["lhs"] if not x["is_wild"]]
    where = [f"{quote(x['attr'])} = {_text(x['value'])}" for x in fixed]
    y = quote(rule["rhs"]["attr"])
    if not rule["rhs"]["is_wild"]:
        where.append(f"({y} IS NULL OR {y} <> {_text(rule['rhs']['value'])})")
        return f"SELECT {quote(row_id)} FROM {table} WHERE " + " AND ".join(where)
    group = ", ".join(quote(x["attr"]) for x in rule["lhs"])
    where += [f"{quote(x['attr'])} IS NOT NULL" for x in rule["lhs"] if x["is_wild"]]
    counted = f"SELECT {group}, {y} AS votes_value, count(*) AS votes_count FROM {table} WHERE {' AND '.join([*where, f'{y} IS NOT NULL'])} GROUP BY {group}, {y}"
    ranked = f"SELECT *, row_number() OVER (PARTITION BY {group} ORDER BY votes_count DESC, votes_value DESC) AS votes_rank FROM ({counted}) counted"
    same = " AND ".join(f"t.{quote(x['attr'])} = m.{quote(x['attr'])}" for x in rule["lhs"])
    return (
        f"SELECT t.{quote(row_id)} FROM {table} t JOIN (SELECT * FROM ({ranked}) ranked WHERE votes_rank = 1) m ON {same} "
        f"WHERE t.{y} IS NULL OR t.{y} <> m.votes_value"
    )


def _bounded(rules: DataFrame) -> list[dict]:
    rows = rules.select("rule_id", "lhs", "rhs").orderBy("rule_id").limit(MOST + 1).collect()
    if len(rows) > MOST:
        raise ValueError("too many rules for statements; use detect()")
    return [r.asDict(recursive=True) for r in rows]


def export_sql(rules: DataFrame, table: str, dialect: str = "ansi") -> list[str]:
    """One statement for each rule; they run in Spark and in other engines."""
    quote = (lambda a: "`" + a.replace("`", "``") + "`") if dialect == "spark" else _name
    return [statement(r, table, quote=quote) for r in _bounded(rules)]


def export_rule_file(rules: DataFrame, path: str) -> None:
    """JSON lines that other quality tools can read: if, then, and an id."""
    pair = lambda x: F.struct(x["attr"].alias("field"), F.when(~x["is_wild"], x["value"]).alias("equals"))
    flat = rules.select(F.col("rule_id").alias("id"), F.transform("lhs", pair).alias("if"), pair(F.col("rhs")).alias("then"))
    flat.write.mode("overwrite").json(path)
