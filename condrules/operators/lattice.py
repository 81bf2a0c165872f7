"""The level-wise baseline: conditions grown one at a time over the whole relation.

Level ``k`` has the frequent sets of ``k`` conditions on different attributes.
Sets of the next level join two sets that share all but one condition, and need
all their subsets to be frequent.  A set gives a rule for each of its conditions
as the consequent, if few enough rows of the antecedent disagree and no smaller
antecedent gave the rule already.  Nothing is tested for significance, penalised
or stopped early.

Sets of conditions are packed into one number (``counts.Constants``).  A level is
counted inside the tasks, on arrays, for its candidates only, while these may be
broadcast; beyond that all cells of its attribute sets are counted and joined.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.functions import checks
from condrules.operators.counts import Constants, item_counts
from condrules.operators.settle import settled
from condrules.operators.stats import BATCH, attributes, frequent_values
from condrules.schema import one_text

#: Attribute sets over all levels beyond which the baseline refuses to start.
ATTRIBUTE_BUDGET = 150_000
#: Candidates of one level that may be broadcast.
MOST_CANDIDATES = 2_000_000


class Lattice:
    """Frequent sets of conditions of a relation, level by level."""

    def __init__(self, rel: DataFrame, min_support: float, max_level: int):
        self.rel, self.total = rel, rel.count()
        self.least = min_support * self.total
        found: dict[str, list[str]] = {}
        counted = []
        # fewer than ``attributes / min_support`` rows; the bound itself is frequent here
        for r in frequent_values(rel, min_support * 0.999).where(F.col("n") >= self.least).collect():
            found.setdefault(r["attr"], []).append(r["value"])
            counted.append((r["attr"], r["value"], r["n"]))
        self.constants = Constants(found, max_level)
        rows = [(self.constants.number[a, v], n) for a, v, n in counted]
        self.first = rel.sparkSession.createDataFrame(rows, "key long, n long")

    def next_candidates(self, level: DataFrame, k: int) -> DataFrame:
        """``key`` of the sets of ``k`` conditions of which all subsets of ``k - 1`` are in ``level``."""
        c, key = self.constants, F.col("key")
        head = key.bitwiseAND(F.lit((1 << c.bits * (k - 2)) - 1).cast("long"))
        last = F.shiftrightunsigned(key, c.bits * (k - 2))
        left = level.select(head.alias("head"), key.alias("a"), c.attribute(last).alias("of_a"))
        right = level.select(head.alias("head"), last.alias("y"), c.attribute(last).alias("of_b"))
        grown = left.join(right, "head").where("of_a < of_b")
        sets = grown.select(F.col("a").bitwiseOR(F.shiftleft("y", c.bits * (k - 1))).alias("key"))
        if k == 2:
            return sets
        # the two sets that were joined are in the level; the others are looked up
        subs = F.array(*[self.without(F.col("key"), i) for i in range(k - 2)])
        listed = sets.select("key", F.explode(subs).alias("sub"))
        found = listed.join(level.select(F.col("key").alias("sub")), "sub", "left_semi")
        return found.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") == k - 2).select("key")

    def without(self, key, i: int):
        """A set without its ``i``-th condition."""
        bits = self.constants.bits
        below = key.bitwiseAND(F.lit((1 << bits * i) - 1).cast("long"))
        above = F.shiftrightunsigned(key, bits * (i + 1)) if bits * (i + 1) < 64 else F.lit(0).cast("long")
        return below.bitwiseOR(F.shiftleft(above, bits * i))

    def count_sets(self, candidates: DataFrame, k: int) -> DataFrame:
        """``key, n`` of candidate sets of ``k`` conditions."""
        candidates = settled(candidates)
        if candidates.count() > MOST_CANDIDATES:
            return self._count_cells(candidates, k)
        keys = np.sort(np.array([r["key"] for r in candidates.collect()], np.int64))
        sets = self._by_attributes(keys, k)
        names = sorted({a for attrs in sets for a in attrs})
        place = {a: i for i, a in enumerate(names)}
        bits = self.constants.bits
        shipped = self.rel.sparkSession.sparkContext.broadcast([([place[a] for a in attrs], own) for attrs, own in sets.items()])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                codes = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
                for at, own in shipped.value:
                    packed = codes[at[0]].copy()
                    for i, j in enumerate(at[1:], 1):
                        packed |= codes[j] << (bits * i)
                    spot = np.minimum(np.searchsorted(own, packed), len(own) - 1)
                    n = np.bincount(spot[own[spot] == packed], minlength=len(own))
                    seen = np.flatnonzero(n)
                    if len(seen):
                        yield pa.RecordBatch.from_arrays([pa.array(own[seen]), pa.array(n[seen])], names=["key", "n"])

        numbered = self.rel.select(*[self.constants.column(a).alias(a) for a in names])
        counted = numbered.mapInArrow(run, "key long, n long")
        return counted.groupBy("key").agg(F.sum("n").alias("n"))

    def _by_attributes(self, keys: np.ndarray, k: int) -> dict[tuple[str, ...], np.ndarray]:
        c = self.constants
        home = np.array([i for i, a in enumerate(sorted(c.first)) for _ in c.values[a]], np.int64)
        parts = np.stack([home[((keys >> (c.bits * i)) & c.mask) - 1] for i in range(k)], 1) if len(keys) else np.empty((0, k), int)
        names, owner = np.unique(parts, axis=0, return_inverse=True)
        attrs = sorted(c.first)
        return {tuple(attrs[i] for i in row): keys[owner.ravel() == j] for j, row in enumerate(names.tolist())}

    def _count_cells(self, candidates: DataFrame, k: int) -> DataFrame:
        kinds = F.array(*[self.constants.attribute(self.constants.part(F.col("key"), i)) for i in range(k)])
        attrs = sorted(self.constants.first)
        sets = [[attrs[i] for i in r["kind"]] for r in candidates.select(kinds.alias("kind")).distinct().collect()]
        counted = item_counts(self.rel.withColumn(BATCH, F.lit(1)), sets, self.constants)
        return counted.select("key", "n").join(candidates, "key", "left_semi")

    def rules_of_level(self, level: DataFrame, below: DataFrame, k: int, max_error: float) -> DataFrame:
        """``lhs, rhs, n_x, n_xy`` of sets whose antecedent rarely disagrees."""
        key = F.col("key")
        turned = F.array(
            *[F.struct(self.without(key, i).alias("lhs"), self.constants.part(key, i).alias("rhs")) for i in range(k)]
        )
        split = level.select(F.col("n").alias("n_xy"), F.inline(turned))
        joined = split.join(below.select(F.col("key").alias("lhs"), F.col("n").alias("n_x")), "lhs")
        return joined.where(F.col("n_xy") >= (1 - max_error) * F.col("n_x")).select("lhs", "rhs", "n_x", "n_xy")

    def minimal(self, found: DataFrame, before: DataFrame, k: int) -> DataFrame:
        """Rules of which no smaller antecedent gave the same consequent before."""
        subs = [F.lit(0).cast("long")]
        for i in range(k - 1):
            part = self.constants.part(F.col("lhs"), i)
            # a condition is put behind the last one of each subset so far
            subs += [self._appended(s, part, k - 1) for s in subs]
        named = F.array_distinct(F.array(*subs))
        listed = found.select("lhs", "rhs", F.explode(F.filter(named, lambda s: (s != 0) & (s != F.col("lhs")))).alias("sub"))
        smaller = before.select(F.col("lhs").alias("sub"), "rhs").distinct()
        covered = listed.join(smaller, ["sub", "rhs"], "left_semi").select("lhs", "rhs").distinct()
        return found.join(covered, ["lhs", "rhs"], "left_anti")

    def _appended(self, code, part, most: int):
        bits = self.constants.bits
        out = part
        for used in range(1, most):
            filled = F.shiftrightunsigned(code, bits * (used - 1)) != 0
            out = F.when(filled, code.bitwiseOR(F.shiftleft(part, bits * used))).otherwise(out)
        return out


def lattice_discover(
    rel: DataFrame, min_support: float, min_conviction: float = 5.0, max_error: float = 0.0, max_level: int = 4,
    attribute_budget: int = ATTRIBUTE_BUDGET,
) -> DataFrame:
    """``rule_id, lhs, rhs, n_x, n_xy, level, support, confidence, conviction`` of minimal rules."""
    d = len(attributes(rel))
    sets = sum(comb(d, k) for k in range(1, max_level + 1))
    if sets > attribute_budget:
        raise ValueError(f"{sets} attribute sets are beyond the baseline's budget of {attribute_budget}")
    grid = Lattice(rel, min_support, max_level)
    c, level = grid.constants, grid.first
    out = None
    for k in range(2, max_level + 1):
        counted = grid.count_sets(grid.next_candidates(level, k), k)
        nxt = settled(counted.where(F.col("n") >= grid.least))
        found = grid.rules_of_level(nxt, level, k, max_error)
        if out is not None:
            found = grid.minimal(found, out, k)
        found = found.withColumn("level", F.lit(k))
        out = settled(found if out is None else out.unionByName(found))
        level = nxt
    n_x, n_xy = F.col("n_x"), F.col("n_xy")
    conf = checks.confidence(n_xy, n_x - n_xy)
    singles = grid.first.select(F.col("key").alias("rhs"), F.col("n").alias("n_y"))
    measured = out.join(F.broadcast(singles), "rhs").select(
        c.described(F.col("lhs"), max_level).alias("lhs"), c.item(F.col("rhs")).alias("rhs"), "n_x", "n_xy", "level",
        (n_xy / F.lit(grid.total)).alias("support"), conf.alias("confidence"),
        checks.conviction(conf, F.col("n_y") / F.lit(grid.total)).alias("conviction"),
    )
    strong = measured.where((F.col("confidence") == 1) | (F.col("conviction") >= min_conviction))
    text = F.concat(F.array_join(F.transform("lhs", one_text), " & "), F.lit("->"), one_text(F.col("rhs")))
    return strong.select(F.sha2(text, 256).alias("rule_id"), "*")
