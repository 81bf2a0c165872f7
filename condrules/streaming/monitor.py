"""Rules on streams: violations as they come, rates over windows, stateful counters."""

from __future__ import annotations

import json
from collections.abc import Iterator
from math import log2

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from condrules.operators.filtering import BROADCAST_RULES, keyed_rules, laid_out, target_of, templates
from condrules.operators.settle import settled
from condrules.params import DiscoveryParams
from condrules.schema import MISSING


def _matched(stream: DataFrame, rules: DataFrame, extra: list[str]) -> tuple[DataFrame, list]:
    own = settled(rules.where(~F.col("rhs.is_wild")).select("rule_id", "lhs", "rhs"))
    n, kinds = own.count(), templates(own)
    if n > BROADCAST_RULES:
        raise ValueError(f"{n} rules are too many to go with a stream")
    keyed = keyed_rules(own, kinds).select("template", "fixed", "rule_id", F.col("rhs.value").alias("expected"))
    return laid_out(stream, kinds, ["row_id", *extra]).join(F.broadcast(keyed), ["template", "fixed"]), kinds


def violation_stream(stream: DataFrame, rules: DataFrame, extra: list[str] = ()) -> DataFrame:
    """Violations of constant rules in a stream: one stream-static join.

    The rules are static and their number is checked before they are broadcast;
    columns ``extra`` such as the event time are carried along.
    """
    rows, kinds = _matched(stream, rules, list(extra))
    found = rows.where(F.col("observed").isNull() | (F.col("observed") != F.col("expected")))
    return found.select("row_id", *extra, "rule_id", target_of(kinds, F.col("template")).alias("attr"), "observed", "expected")


def tumbling(violations: DataFrame, width: str = "1 hour") -> DataFrame:
    return _rates(violations, F.window("ts", width))


def sliding(violations: DataFrame, width: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    return _rates(violations, F.window("ts", width, step))


def sessions(violations: DataFrame, gap: str = "10 minutes", by: str = "user_id") -> DataFrame:
    """Violations by user and session of activity."""
    return violations.groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(
        F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n"
    )


def _rates(violations: DataFrame, window) -> DataFrame:
    counted = violations.groupBy(window.alias("w"), "rule_id").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "rule_id", "n")


def with_lateness(stream: DataFrame, delay: str = "30 minutes") -> DataFrame:
    """Rows later than ``delay`` behind the newest event are dropped by what follows."""
    return stream.withWatermark("ts", delay)


def once_per_row(violations: DataFrame, delay: str = "30 minutes") -> DataFrame:
    """A violation that is delivered twice counts once."""
    return violations.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["row_id", "rule_id"])


def pairs_within(first: DataFrame, second: DataFrame, minutes: int = 10, delay: str = "30 minutes") -> DataFrame:
    """Violations of two rules by one user within some minutes: a stream-stream join."""
    a = first.withWatermark("ts", delay).select("user_id", F.col("ts").alias("ts_a"), F.col("rule_id").alias("rule_a"))
    b = second.withWatermark("ts", delay).select(F.col("user_id").alias("u"), F.col("ts").alias("ts_b"), F.col("rule_id").alias("rule_b"))
    near = F.expr(f"ts_b BETWEEN ts_a AND ts_a + INTERVAL {minutes} MINUTES")
    return a.join(b, (F.col("user_id") == F.col("u")) & near & (F.col("rule_a") != F.col("rule_b"))).drop("u")


def dropped_late(query) -> int:
    """Rows that a query's stateful operators passed over as too late, so far."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in p["stateOperators"])


COUNTERS = "rule_id string, rows_seen long, rc long, ri long, rv long, support double, score double, score_cv double, stable boolean"
_STATE = "json string"


def stateful_counters(stream: DataFrame, rules: DataFrame, params: DiscoveryParams) -> DataFrame:
    """Counters and stability of constant rules over a stream of rows, as in batch.

    All rows go to all rules of a template, irrelevant ones too.  The state of a
    template holds its attributes' value counts, from which entropies follow, and
    three numbers and the last scores of each rule: it is bounded by domains and
    rules.  A score is taken after every ``check_every`` rows.
    """
    own = settled(rules.where(~F.col("rhs.is_wild")).select("rule_id", "lhs", "rhs"))
    kinds = templates(own)
    if own.count() > BROADCAST_RULES:
        raise ValueError("too many rules to go with a stream")
    by_template: dict[int, dict[tuple, list[tuple[str, str]]]] = {}
    for r in keyed_rules(own, kinds).select("template", "fixed", "rule_id", "rhs.value").collect():
        by_template.setdefault(r["template"], {}).setdefault(tuple(r["fixed"]), []).append((r["rule_id"], r["value"]))
    window, bound = params.stability_window, params.stability_threshold if params.stability_threshold is not None else -1.0

    def bits(counts: dict[str, int], total: int) -> float:
        return -sum(n / total * log2(n / total) for n in counts.values())

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        asked = by_template[key[0]]
        if state.exists:
            now = json.loads(state.get[0])
        else:
            now = {"seen": 0, "values": [{} for _ in range(len(kinds[key[0]].fixed) + 1)], "rules": {}}
            now["rules"] = {rule: [0, 0, []] for own_rules in asked.values() for rule, _ in own_rules}
        out = []
        for part in parts:
            for fixed, observed in zip(part["fixed"], part["observed"]):
                now["seen"] += 1
                for counts, value in zip(now["values"], (*fixed, observed)):
                    value = MISSING if value is None else value
                    counts[value] = counts.get(value, 0) + 1
                for rule, wanted in asked.get(tuple(fixed), ()):
                    now["rules"][rule][observed != wanted] += 1
                seen = now["seen"]
                if seen % params.check_every == 0:
                    certainty = sum(bits(c, seen) for c in now["values"])
                    for rule, about in now["rules"].items():
                        rc, ri, history = about
                        rv = seen - rc - ri
                        support = rc / (rc + rv) if rc + rv else 0.0
                        about[2] = history = [*history, support * certainty][-window:]
                        mean = sum(history) / len(history)
                        spread = (sum((h - mean) ** 2 for h in history) / len(history)) ** 0.5
                        cv = spread / mean if mean > 0 else float("inf")
                        out.append((rule, seen, rc, ri, rv, support, history[-1], cv, len(history) == window and cv <= bound))
        state.update((json.dumps(now),))
        yield pd.DataFrame(out, columns=[c.split(" ")[0] for c in COUNTERS.split(", ")])

    rows = laid_out(stream, kinds, whole_only=False).select("template", "fixed", "observed")
    return rows.groupBy("template").applyInPandasWithState(step, COUNTERS, _STATE, "append", GroupStateTimeout.NoTimeout)
