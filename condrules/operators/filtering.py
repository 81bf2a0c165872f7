"""Filters after refinement: support, conviction, subsumption."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators.settle import settled
from condrules.operators.stats import value_counts
from condrules.schema import literal_list, one_text, text_of


def with_measures(rules: DataFrame, counts: str = "adjusted", noise: float = 0.0) -> DataFrame:
    """Support, confidence, inconsistency and conviction of each rule.

    ``live`` counters are those of refinement, with penalised rows moved out of
    the inconsistent ones; ``raw`` are plain counts.  ``adjusted`` takes plain
    counts and divides the confidence by what a true rule can reach when a share
    ``noise`` of all values is wrong: every cell that it reads must be right.
    The raw confidence is reported in any case.
    """
    rc, live_ri, live_rv = F.col("counts.rc"), F.col("counts.ri"), F.col("counts.rv")
    raw_ri = F.col("n_x") - F.col("n_xy")
    ri = live_ri if counts == "live" else raw_ri
    rv = live_rv if counts == "live" else F.col("rows_seen") - F.col("n_x")
    conf = checks.confidence(rc, ri)
    if counts == "adjusted":
        reach = F.pow(F.lit(1 - noise), F.size("lhs") + 1)
        conf = F.least(F.lit(1.0), conf / reach)
    return rules.select(
        "*",
        checks.support(rc, rv).alias("support"),
        conf.alias("confidence"),
        checks.inconsistency(ri, rc).alias("inconsistency"),
        checks.conviction(conf, F.col("p_rhs")).alias("conviction"),
        checks.confidence(rc, raw_ri).alias("raw_confidence"),
    )


def filter_rules(measured: DataFrame, min_support: float, min_conviction: float) -> DataFrame:
    """Rules that meet both bounds; a confidence of 1 has infinite conviction."""
    enough = F.col("support") >= min_support
    strong = (F.col("confidence") == 1) | (F.col("conviction") >= min_conviction)
    return measured.where(enough & strong)


def _proper_subsets(lhs):
    """All proper, non-empty subsets of up to four conditions, as texts."""
    grown = F.aggregate(
        lhs,
        F.array(F.array().cast("array<string>")),
        lambda acc, x: F.concat(acc, F.transform(acc, lambda s: F.array_append(s, one_text(x)))),
    )
    return F.transform(F.filter(grown, lambda s: (F.size(s) > 0) & (F.size(s) < F.size(lhs))), lambda s: F.array_join(s, " & "))


def drop_subsumed(rules: DataFrame) -> DataFrame:
    """Without rules whose antecedent contains another rule's, for one consequent.

    Each rule names its antecedent's subsets; one that is a rule's antecedent
    itself subsumes it.  An equi join on (consequent, subset), linear in rules.
    """
    named = rules.withColumn("__rhs", one_text(F.col("rhs"))).withColumn("__lhs", text_of(F.col("lhs")))
    subsets = named.select("rule_id", "__rhs", F.explode(_proper_subsets(F.col("lhs"))).alias("__lhs"))
    subsumed = subsets.join(named.select("__rhs", "__lhs"), ["__rhs", "__lhs"], "left_semi").select("rule_id").distinct()
    return rules.join(subsumed, "rule_id", "left_anti")


def measure_on(rel: DataFrame, rules: DataFrame) -> DataFrame:
    """``rule_id, n, n_x, n_xy, n_y`` of rules, also with wildcards, over a relation.

    One scan: every row is laid out once for each template of the rules and
    joined with them by the values it fixes.
    """
    total, rules = rel.count(), settled(rules.select("rule_id", "lhs", "rhs"))
    count = rules.count()
    if not count:
        return rel.sparkSession.createDataFrame([], "rule_id string, n long, n_x long, n_xy long, n_y long")
    kinds = templates(rules)
    keyed = keyed_rules(rules, kinds)
    joined = laid_out(rel, kinds).join(small(keyed, count), ["template", "fixed"])
    hit = F.col("rhs.is_wild") | (F.col("observed") == F.col("rhs.value"))
    sums = joined.groupBy("rule_id").agg(F.count(F.lit(1)).alias("n_x"), F.count(F.when(hit, 1)).alias("n_xy"))
    targets = sorted({k.target for k in kinds})
    values = value_counts(rel, targets).select("attr", "value", F.col("n").alias("n_y"))
    asked = rules.select("rule_id", F.col("rhs.attr").alias("attr"), F.col("rhs.value").alias("value"), F.col("rhs.is_wild").alias("open"))
    met = asked.join(values, ["attr", "value"], "left").select(
        "rule_id", F.when(F.col("open"), F.lit(total)).otherwise(F.coalesce("n_y", F.lit(0))).cast("long").alias("n_y")
    )
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return met.join(sums, "rule_id", "left").select(
        "rule_id", F.lit(total).cast("long").alias("n"), zero("n_x"), zero("n_xy"), "n_y"
    )


# ---- templates: what rules read ----------------------------------------------

#: Rules above this many are joined by shuffle instead of broadcast.
BROADCAST_RULES = 100_000


def small(rules: DataFrame, n: int) -> DataFrame:
    """Rules to be broadcast while there are few enough of them."""
    return F.broadcast(rules) if n <= BROADCAST_RULES else rules


@dataclass(frozen=True, order=True)
class Template:
    """Attributes that an antecedent fixes, those it leaves open, and the consequent."""

    fixed: tuple[str, ...]
    target: str
    wild: bool
    opened: tuple[str, ...] = ()


def _attrs(lhs: Column, wild: bool) -> Column:
    return F.array_sort(F.transform(F.filter(lhs, lambda x: x["is_wild"] == F.lit(wild)), lambda x: x["attr"]))


def templates(rules: DataFrame) -> list[Template]:
    """What the rules read; their number is bounded by the attributes, not by the rules."""
    lhs = F.col("lhs")
    opened = F.when(F.col("rhs.is_wild"), _attrs(lhs, True)).otherwise(F.array().cast("array<string>"))
    rows = rules.select(_attrs(lhs, False).alias("fixed"), "rhs.attr", "rhs.is_wild", opened.alias("opened")).distinct().collect()
    return sorted(Template(tuple(r["fixed"]), r["attr"], r["is_wild"], tuple(r["opened"])) for r in rows)


def keyed_rules(rules: DataFrame, kinds: list[Template]) -> DataFrame:
    """``template, fixed, rule_id, rhs``: the number of a rule's template and its constants."""
    lhs = F.col("lhs")
    rows = [(i, list(k.fixed), k.target, k.wild, list(k.opened)) for i, k in enumerate(kinds)]
    names = "template int, __fixed array<string>, __target string, __wild boolean, __opened array<string>"
    opened = F.when(F.col("rhs.is_wild"), _attrs(lhs, True)).otherwise(F.array().cast("array<string>"))
    constants = F.array_sort(F.transform(F.filter(lhs, lambda x: ~x["is_wild"]), lambda x: F.struct(x["attr"], x["value"])))
    read = rules.select(
        _attrs(lhs, False).alias("__fixed"), F.col("rhs.attr").alias("__target"), F.col("rhs.is_wild").alias("__wild"),
        opened.alias("__opened"), F.transform(constants, lambda x: x["value"]).alias("fixed"), "rule_id", "rhs",
    )
    # one row for each template
    known = F.broadcast(rules.sparkSession.createDataFrame(rows, names))
    return read.join(known, ["__fixed", "__target", "__wild", "__opened"]).select("template", "fixed", "rule_id", "rhs")


def laid_out(rel: DataFrame, kinds: list[Template], keep: list[str] = (), whole_only: bool = True) -> DataFrame:
    """``keep..., template, fixed, opened, observed``: each row once for each template.

    Templates of which the row lacks a value are left out, unless all are wanted.  A relation, or a
    stream, is read once, however many templates there are.
    """
    attrs = sorted({a for k in kinds for a in (*k.fixed, *k.opened, k.target)})
    place = {a: i for i, a in enumerate(attrs)}
    numbers = lambda names: "array(" + ",".join(str(place[a]) for a in names) + ")"
    wanted = ",".join(
        f"named_struct('t', {i}, 'f', cast({numbers(k.fixed)} as array<int>), 'o', cast({numbers(k.opened)} as array<int>), 'y', {place[k.target]})"
        for i, k in enumerate(kinds)
    )
    values = rel.select(*keep, F.array(*[F.col(f"`{a}`") for a in attrs]).alias("__values"))
    each = values.select(*keep, "__values", F.explode(F.expr(f"array({wanted})")).alias("__t"))
    taken = lambda names: F.transform(names, lambda i: F.get("__values", i))
    rows = each.select(
        *keep, F.col("__t.t").alias("template"), taken(F.col("__t.f")).alias("fixed"), taken(F.col("__t.o")).alias("opened"),
        F.get("__values", F.col("__t.y")).alias("observed"),
    )
    whole = lambda c: ~F.exists(c, lambda v: v.isNull())
    return rows.where(whole(F.col("fixed")) & whole(F.col("opened"))) if whole_only else rows


def target_of(kinds: list[Template], template: Column) -> Column:
    """The consequent's attribute of a template."""
    return F.get(literal_list([k.target for k in kinds]), template)
