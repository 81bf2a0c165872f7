"""Counts of sets of conditions, per batch and over prefixes.

The three counters of a rule follow from two counts, those of its antecedent and
of its whole pattern, and both are counts of sets of conditions.  A row is looked
at once: each kept combination is a cube over (batch, values), summed before the
shuffle; smaller sets are sums of its cells.  A set that several combinations
hold is taken from the first of them.

Frequent constants are numbered, so a set of conditions is one long number, and
all keys are numbers.  What is known of a set over all batches is one row.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from condrules.operators.stats import BATCH
from condrules.schema import ITEM, item, literal_list

Pattern = tuple[tuple[str, str], ...]
#: Columns of item counts, and of patterns with their counts by batch.
ITEMS = "key long, batch_no int, n long"
PATTERNS = "rhs int, lhs long, xy array<struct<batch_no:int,n:long>>, x array<struct<batch_no:int,n:long>>"


class Constants:
    """Frequent constants as numbers from 1, by attribute and value; sets of them as one number.

    Their number is below ``attributes / min_support``; a set of ``size`` of them
    must fit into 63 bits (four of 32,767 constants, for one).
    """

    def __init__(self, frequent: dict[str, list[str]], size: int):
        self.items = [(a, v) for a in sorted(frequent) for v in sorted(frequent[a])]
        self.bits = max(1, len(self.items).bit_length())
        if self.bits * size > 63:
            raise ValueError(f"{len(self.items)} constants in sets of {size} do not fit into a number; raise min_support")
        self.number = {c: i for i, c in enumerate(self.items, 1)}
        self.first: dict[str, int] = {}
        for i, (a, _) in enumerate(self.items, 1):
            self.first.setdefault(a, i)
        self.values = {a: sorted(v) for a, v in frequent.items()}
        self.mask = (1 << self.bits) - 1

    def pattern(self, code: int) -> Pattern:
        """The conditions of a set, by attribute."""
        out = []
        while code:
            out.append(self.items[(code & self.mask) - 1])
            code >>= self.bits
        return tuple(out)

    def column(self, attr: str) -> Column:
        """Number of an attribute's value; 0 where it is not frequent or missing."""
        values = self.values.get(attr, [])
        if not values:
            return F.lit(0).cast("long")
        at = F.coalesce(F.array_position(literal_list(values), F.col(f"`{attr}`")), F.lit(0))
        return F.when(at > 0, at + F.lit(self.first[attr] - 1)).otherwise(F.lit(0)).cast("long")

    def item(self, number: Column) -> Column:
        """A number as a condition."""
        attrs, values = literal_list([a for a, _ in self.items]), literal_list([v for _, v in self.items])
        at = number.cast("int")
        return item(F.element_at(attrs, at), F.element_at(values, at))

    def described(self, code: Column, size: int) -> Column:
        """A set as an array of conditions."""
        numbers = F.array(*[self.part(code, i) for i in range(size)])
        empty = F.array().cast(f"array<{ITEM}>")
        return F.when(code == 0, empty).otherwise(F.transform(F.filter(numbers, lambda k: k > 0), self.item))

    def attribute(self, number: Column) -> Column:
        """Place of a constant's attribute in alphabetical order."""
        place = {a: i for i, a in enumerate(sorted(self.first))}
        return F.element_at(literal_list([place[a] for a, _ in self.items]), number.cast("int"))

    def part(self, code: Column, i: int) -> Column:
        return F.shiftrightunsigned(code, self.bits * i).bitwiseAND(F.lit(self.mask).cast("long"))


def _packed(parts: list[Column], bits: int) -> Column:
    out = parts[0]
    for i, p in enumerate(parts[1:], 1):
        out = out.bitwiseOR(F.shiftleft(p, bits * i))
    return out


def _positions(size: int) -> list[tuple[int, ...]]:
    """Non-empty subsets of a combination's positions."""
    return [s for k in range(1, size + 1) for s in combinations(range(size), k)]


def item_counts(rel: DataFrame, combos: list[list[str]], constants: Constants) -> DataFrame:
    """``key, batch_no, n`` of all observed sets of conditions within a combination.

    All are sums over rows, so tables of several sets of batches may be united.
    """
    size, bits = len(combos[0]), constants.bits
    attrs = sorted({a for c in combos for a in c})
    place = {a: i for i, a in enumerate(attrs)}
    numbered = rel.select(BATCH, F.array(*[constants.column(a) for a in attrs]).alias("codes"))
    wanted = literal_list([[place[a] for a in c] for c in combos])
    cell = F.transform(wanted, lambda p: _packed([F.get("codes", p[i]) for i in range(size)], bits))
    cells = numbered.select(BATCH, F.posexplode(cell).alias("combo", "cell")).groupBy("combo", BATCH, "cell")
    cube = cells.agg(F.count(F.lit(1)).alias("n"))
    sets = _positions(size)
    owner: dict[tuple[str, ...], int] = {}
    masks = []
    for k, c in enumerate(combos):
        mask = 0
        for bit, s in enumerate(sets):
            if owner.setdefault(tuple(c[i] for i in s), k) == k:
                mask |= 1 << bit
        masks.append(mask)
    owned = F.get(literal_list(masks), F.col("combo"))
    keys = []
    for bit, s in enumerate(sets):
        parts = [constants.part(F.col("cell"), i) for i in s]
        whole = owned.bitwiseAND(F.lit(1 << bit).cast("long")) != 0
        for p in parts:
            whole = whole & (p > 0)
        keys.append(F.when(whole, _packed(parts, bits)))
    listed = cube.select(BATCH, "n", F.explode(F.array_compact(F.array(*keys))).alias("key"))
    return listed.groupBy("key", BATCH).agg(F.sum("n").alias("n")).select("key", F.col(BATCH).cast("int").alias(BATCH), "n")


def patterns_of(items: DataFrame, constants: Constants, size: int) -> DataFrame:
    """``rhs, lhs, xy, x``: each observed pattern with its counts by batch.

    A set of conditions is the whole pattern of as many rules as it has
    conditions.  ``x`` has the antecedent's counts in all batches; it is null for
    the empty antecedent, which every row meets.
    """
    whole = items.groupBy("key").agg(F.collect_list(F.struct(F.col(BATCH).alias("batch_no"), "n")).alias("counts"))
    bits, key = constants.bits, F.col("key")
    turned = []
    for z in range(size):
        own = constants.part(key, z)
        below = key.bitwiseAND(F.lit((1 << bits * z) - 1).cast("long"))
        above = F.shiftleft(F.shiftrightunsigned(key, bits * (z + 1)), bits * z) if bits * (z + 1) < 64 else F.lit(0).cast("long")
        turned.append(F.when(own > 0, F.struct(own.cast("int").alias("rhs"), below.bitwiseOR(above).alias("lhs"))))
    xy = whole.select(F.inline(F.array_compact(F.array(*turned))), F.col("counts").alias("xy"))
    x = whole.select(key.alias("lhs"), F.col("counts").alias("x"))
    return xy.join(x, "lhs", "left").select("rhs", "lhs", "xy", "x")


def pattern_counts(rel: DataFrame, combos: list[list[str]], frequent: dict[str, list[str]]) -> DataFrame:
    """``rhs_attr, rhs_value, lhs, batch_no, n_xy, n_x`` of all observed patterns, in words.

    ``n_xy`` and ``n_x`` count rows of one batch.  Batches in which the
    antecedent occurs and the whole pattern does not are included for every
    pattern that occurs in some batch; the empty antecedent is left out.
    """
    size = len(combos[0])
    constants = Constants(frequent, size)
    found = patterns_of(item_counts(rel, combos, constants), constants, size).where("lhs <> 0")
    by_batch = found.select("rhs", "lhs", "xy", F.inline("x")).withColumnRenamed("n", "n_x")
    own = F.filter("xy", lambda c: c["batch_no"] == F.col("batch_no"))
    rhs = constants.item(F.col("rhs"))
    return by_batch.select(
        rhs["attr"].alias("rhs_attr"), rhs["value"].alias("rhs_value"), constants.described(F.col("lhs"), size - 1).alias("lhs"),
        F.col("batch_no").alias(BATCH), F.coalesce(F.get(own, F.lit(0))["n"], F.lit(0)).alias("n_xy"), "n_x",
    )


def prefix_counts(patterns: DataFrame, sizes: DataFrame) -> DataFrame:
    """Counters of each pattern over all rows up to each batch."""
    keys = ["rhs_attr", "rhs_value", "lhs"]
    # one row for each checkpoint
    frame = patterns.select(*keys).distinct().join(F.broadcast(sizes))
    full = frame.join(patterns, [*keys, BATCH], "left")
    upto = Window.partitionBy(*keys).orderBy(BATCH)
    n_xy = F.coalesce(F.sum("n_xy").over(upto), F.lit(0))
    n_x = F.coalesce(F.sum("n_x").over(upto), F.lit(0))
    return full.select(
        *keys, BATCH, n_xy.alias("rc"), (n_x - n_xy).alias("ri"), (F.col("rows_seen") - n_x).alias("rv"), "rows_seen"
    )
