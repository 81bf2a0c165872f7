"""Frequencies, entropies and strengths of attributes, in bits.

Counts are made by one long-form aggregation with partial sums before the
shuffle.  A pair of values is counted once for each pair of attributes; for wide
relations ``pair_counts`` makes the contingency tables inside each task with
Arrow and numpy, so a row does not become thousands of rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import log

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from condrules.schema import MISSING

ROW = "row_id"
BATCH = "batch_no"
#: From this many attributes on, contingency tables are made inside the tasks.
WIDE = 8
#: Rows that are counted together, the largest table of a pair that a task holds, and cells of all its tables.
_TOGETHER, _TABLE, _TABLES = 1 << 15, 1 << 16, 1 << 23


def attributes(rel: DataFrame) -> list[str]:
    """The attributes of a relation, in alphabetical order."""
    return sorted(c for c in rel.columns if c not in (ROW, BATCH))


def symbol(attr: str) -> Column:
    return F.coalesce(F.col(f"`{attr}`"), F.lit(MISSING))


def _keys(rel: DataFrame, by_batch: bool) -> list[str]:
    return [BATCH] if by_batch and BATCH in rel.columns else []


def value_counts(rel: DataFrame, attrs: list[str] | None = None, by_batch: bool = False) -> DataFrame:
    """``[batch_no,] attr, value, n``; a missing value counts as a symbol."""
    attrs, keys = attrs or attributes(rel), _keys(rel, by_batch)
    pairs = F.array(*[F.struct(F.lit(a).alias("attr"), symbol(a).alias("value")) for a in attrs])
    long = rel.select(*keys, F.inline(pairs))
    return long.groupBy(*keys, "attr", "value").agg(F.count(F.lit(1)).alias("n"))


def _pairs(attrs: list[str]) -> list[tuple[str, str]]:
    attrs = sorted(attrs)
    return [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :]]


def pair_counts(rel: DataFrame, pairs: list[tuple[str, str]] | None = None, by_batch: bool = False) -> DataFrame:
    """``[batch_no,] a, b, va, vb, n`` for pairs of attributes (all by default)."""
    pairs, keys = pairs or _pairs(attributes(rel)), _keys(rel, by_batch)
    used = sorted({x for p in pairs for x in p})
    if len(used) >= WIDE:
        return _packed_pair_counts(rel, pairs, used, keys) if keys else _held_pair_counts(rel, pairs, used)
    rows = F.array(
        *[
            F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), symbol(a).alias("va"), symbol(b).alias("vb"))
            for a, b in pairs
        ]
    )
    long = rel.select(*keys, F.inline(rows))
    return long.groupBy(*keys, "a", "b", "va", "vb").agg(F.count(F.lit(1)).alias("n"))


def coded(column: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Codes of a column's values, and the values."""
    found = column.dictionary_encode()
    return found.indices.to_numpy(zero_copy_only=False).astype(np.int64), found.dictionary


def _packed_pair_counts(rel: DataFrame, pairs: list[tuple[str, str]], used: list[str], keys: list[str]) -> DataFrame:
    place = {a: i for i, a in enumerate(used)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            codes, names = zip(*(coded(batch.column(i)) for i in range(len(used))))
            stretch, numbers = coded(batch.column(len(used))) if keys else (0, None)
            for a, b in pairs:
                i, j = place[a], place[b]
                width, height = len(names[j]), len(names[i])
                cells, n = np.unique((stretch * height + codes[i]) * width + codes[j], return_counts=True)
                found = [
                    pa.array([a] * len(cells), pa.string()), pa.array([b] * len(cells), pa.string()),
                    names[i].take(pa.array(cells // width % height)), names[j].take(pa.array(cells % width)), pa.array(n, pa.int64()),
                ]
                if keys:
                    found.append(numbers.take(pa.array(cells // (width * height))))
                yield pa.RecordBatch.from_arrays(found, names=["a", "b", "va", "vb", "n", *keys])

    ddl = "a string, b string, va string, vb string, n long" + "".join(f", {k} int" for k in keys)
    long = rel.select(*[symbol(a).alias(a) for a in used], *[F.col(k).cast("int").alias(k) for k in keys]).mapInArrow(run, ddl)
    return long.groupBy(*keys, "a", "b", "va", "vb").agg(F.sum("n").alias("n"))


class _Codes:
    """Numbers of an attribute's values, the same in all batches of a task."""

    def __init__(self) -> None:
        self.values: list[str] = []
        self._number: dict[str, int] = {}

    def of(self, column: pa.Array) -> np.ndarray:
        own, names = coded(column)
        found = []
        for v in names.to_pylist():
            if v not in self._number:
                self._number[v] = len(self.values)
                self.values.append(v)
            found.append(self._number[v])
        return np.array(found, np.int64)[own]


_PAIR_TABLE = pa.schema([("a", pa.string()), ("b", pa.string()), ("va", pa.string()), ("vb", pa.string()), ("n", pa.int64())])


class _Tables:
    """Contingency tables of pairs of attributes that grow with a task's rows.

    A pair with more than ``_TABLE`` possible cells is counted by its present
    cells, and handed on each time; the others are held as arrays until all have
    ``_TABLES`` cells.
    """

    def __init__(self, pairs: list[tuple[str, str]], used: list[str]) -> None:
        place = {a: i for i, a in enumerate(used)}
        self.used, self.codes = used, [_Codes() for _ in used]
        self.pairs = sorted((place[a], place[b]) for a, b in pairs)
        self.held: dict[tuple[int, int], np.ndarray] = {}

    def add(self, rows: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        sizes = [len(c.values) for c in self.codes]
        for i, j in self.pairs:
            height, width = sizes[i], sizes[j]
            cells = rows[i] * width
            cells += rows[j]
            if height * width > _TABLE:
                if (i, j) in self.held:
                    yield self._batch(i, [(j, *self._present(self.held.pop((i, j))))])
                found, n = np.unique(cells, return_counts=True)
                yield self._batch(i, [(j, found // width, found % width, n)])
                continue
            now = np.bincount(cells, minlength=height * width).reshape(height, width)
            before = self.held.get((i, j))
            if before is not None and before.shape == now.shape:
                before += now
            else:
                if before is not None:
                    now[: before.shape[0], : before.shape[1]] += before
                self.held[i, j] = now
        if sum(t.size for t in self.held.values()) > _TABLES:
            yield from self.rest()

    @staticmethod
    def _present(table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        first, second = np.nonzero(table)
        return first, second, table[first, second]

    def rest(self) -> Iterator[pa.RecordBatch]:
        """What is held: a batch for each first attribute."""
        parts: dict[int, list] = {}
        for (i, j), table in sorted(self.held.items()):
            parts.setdefault(i, []).append((j, *self._present(table)))
        self.held = {}
        for i, found in parts.items():
            yield self._batch(i, found)

    def _batch(self, i: int, found: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        sizes = [len(n) for *_, n in found]
        columns = [
            pa.array([self.used[i]], pa.string()).take(pa.array(np.zeros(sum(sizes), np.int64))),
            pa.array([self.used[j] for j, *_ in found], pa.string()).take(pa.array(np.repeat(np.arange(len(found)), sizes))),
            pa.array(self.codes[i].values, pa.string()).take(pa.array(np.concatenate([x for _, x, _, _ in found]))),
            pa.concat_arrays([pa.array(self.codes[j].values, pa.string()).take(pa.array(y)) for j, _, y, _ in found]),
            pa.array(np.concatenate([n for *_, n in found]), pa.int64()),
        ]
        return pa.RecordBatch.from_arrays(columns, schema=_PAIR_TABLE)


def _held_pair_counts(rel: DataFrame, pairs: list[tuple[str, str]], used: list[str]) -> DataFrame:
    """Pair counts by tables that a task holds over all its rows, so it hands on each cell once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables, waiting, n = _Tables(pairs, used), [], 0
        for batch in batches:
            waiting.append([c.of(batch.column(i)) for i, c in enumerate(tables.codes)])
            n += batch.num_rows
            if n >= _TOGETHER:
                yield from tables.add([np.concatenate(c) for c in zip(*waiting)])
                waiting, n = [], 0
        if n:
            yield from tables.add([np.concatenate(c) for c in zip(*waiting)])
        yield from tables.rest()

    long = rel.select(*[symbol(a).alias(a) for a in used]).mapInArrow(run, "a string, b string, va string, vb string, n long")
    return long.groupBy("a", "b", "va", "vb").agg(F.sum("n").alias("n"))


def values_of_pairs(both: DataFrame, attrs: list[str]) -> DataFrame:
    """``attr, value, n`` from the counts of all pairs of at least two attributes."""
    first, second = sorted(attrs)[:2]
    # each attribute from one pair that has it: the first with the second, the others with the first
    one = F.when((F.col("a") == first) & (F.col("b") == second), F.struct(F.col("a").alias("attr"), F.col("va").alias("value")))
    other = F.when(F.col("a") == first, F.struct(F.col("b").alias("attr"), F.col("vb").alias("value")))
    long = both.where(F.col("a") == first).select("n", F.inline(F.array_compact(F.array(one, other))))
    return long.groupBy("attr", "value").agg(F.sum("n").alias("n"))


def attribute_entropy(counts: DataFrame) -> DataFrame:
    """``attr, bits`` from value counts."""
    return _entropy(counts, ["attr"])


def _entropy(counts: DataFrame, names: list[str]) -> DataFrame:
    """Two sums for each group, made before the shuffle: no group is gathered."""
    sums = counts.groupBy(*names).agg(
        F.sum("n").alias("total"), F.sum(F.col("n") * F.log2(F.col("n").cast("double"))).alias("nlogn")
    )
    return sums.select(*names, (F.log2(F.col("total").cast("double")) - F.col("nlogn") / F.col("total")).alias("bits"))


def joint_entropy(counts: DataFrame) -> DataFrame:
    """``a, b, bits`` from pair counts."""
    return _entropy(counts, ["a", "b"])


def pair_strength(rel: DataFrame, pairs: list[tuple[str, str]] | None = None, sample: float | None = None) -> DataFrame:
    """``a, b, mi_bits, h_joint``: mutual information of pairs of attributes.

    ``sample`` takes that share of the rows, by a hash of their number.
    """
    if sample is not None:
        rel = rel.where(F.pmod(F.xxhash64(ROW), F.lit(1_000_000)) < int(sample * 1_000_000))
    return strength_of(value_counts(rel), pair_counts(rel, pairs))


def strength_of(values: DataFrame, pairs: DataFrame) -> DataFrame:
    """``a, b, mi_bits, h_joint`` from the counts of values and of pairs of them."""
    alone = attribute_entropy(values).select("attr", "bits")
    both = joint_entropy(pairs)
    first = alone.select(F.col("attr").alias("a"), F.col("bits").alias("h_a"))
    second = alone.select(F.col("attr").alias("b"), F.col("bits").alias("h_b"))
    joined = both.join(F.broadcast(first), "a").join(F.broadcast(second), "b")
    return joined.select("a", "b", (F.col("h_a") + F.col("h_b") - F.col("bits")).alias("mi_bits"), F.col("bits").alias("h_joint"))


def frequent_values(rel: DataFrame, min_support: float, attrs: list[str] | None = None) -> DataFrame:
    """``attr, value, n, freq`` of constants above the support; never missing values."""
    return frequent_of(value_counts(rel, attrs), min_support)


def frequent_of(counts: DataFrame, min_support: float) -> DataFrame:
    """``frequent_values`` from counts of values."""
    # one row for each attribute
    totals = counts.groupBy("attr").agg(F.sum("n").alias("total"))
    freq = counts.join(F.broadcast(totals), "attr").withColumn("freq", F.col("n") / F.col("total")).drop("total")
    return freq.where((F.col("freq") > min_support) & (F.col("value") != MISSING))


# ---- over prefixes of the batches -------------------------------------------


def batch_sizes(rel: DataFrame) -> DataFrame:
    """``batch_no, rows_seen``: rows of all batches up to each."""
    return sizes_of(rel.groupBy(BATCH).agg(F.count(F.lit(1)).alias("n")))


def sizes_of(own: DataFrame) -> DataFrame:
    """Running sums of the batches' rows: one row for each checkpoint."""
    return own.select(BATCH, F.sum("n").over(Window.orderBy(BATCH)).alias("rows_seen"))


def prefix_bits(counts: DataFrame, names: list[str], values: list[str], sizes: DataFrame) -> DataFrame:
    """Entropies of every prefix, from what each batch changes.

    A batch moves ``sum n log n`` only at the values that it holds, so a value
    costs one row for each batch it occurs in.
    """
    upto = F.sum("n").over(Window.partitionBy(*names, *values).orderBy(BATCH)).cast("double")
    seen = counts.withColumn("upto", upto).withColumn("was", F.col("upto") - F.col("n"))
    term = lambda c: F.when(c > 0, c * F.log2(c)).otherwise(0.0)
    moved = seen.groupBy(*names, BATCH).agg(F.sum(term(F.col("upto")) - term(F.col("was"))).alias("moved"))
    # every batch needs a row for every attribute, also where nothing moved
    frame = moved.select(*names).distinct().join(F.broadcast(sizes))
    full = frame.join(moved, [*names, BATCH], "left").withColumn("moved", F.coalesce("moved", F.lit(0.0)))
    total = F.sum("moved").over(Window.partitionBy(*names).orderBy(BATCH))
    return full.select(
        *names, BATCH, "rows_seen", (F.log2(F.col("rows_seen").cast("double")) - total / F.col("rows_seen")).alias("bits")
    )


def prefix_entropy(rel: DataFrame, attrs: list[str] | None = None) -> DataFrame:
    """``attr, batch_no, rows_seen, bits`` over all rows up to each batch."""
    return prefix_bits(value_counts(rel, attrs, by_batch=True), ["attr"], ["value"], batch_sizes(rel))


def prefix_joint_entropy(rel: DataFrame, pairs: list[tuple[str, str]] | None = None) -> DataFrame:
    """``a, b, batch_no, rows_seen, bits`` over all rows up to each batch."""
    return prefix_bits(pair_counts(rel, pairs, by_batch=True), ["a", "b"], ["va", "vb"], batch_sizes(rel))


def checkpoint(bucket: Column, dense: int, growth: float) -> Column:
    """Number of the checkpoint that closes the stretch which a batch lies in.

    The first ``dense`` batches have one each; after them a checkpoint comes when
    the rows have grown by the factor ``growth`` (1: after every batch).  So their
    number follows the logarithm of the rows, by one rule at every size.
    """
    if growth <= 1:
        return bucket
    later = F.ceil(F.log(bucket / F.lit(float(dense))) / F.lit(log(growth))) + dense
    return F.when(bucket <= dense, bucket).otherwise(later)


def with_batches(
    rel: DataFrame, check_every: int, seed: int = 7, order: str = "hash", rows: int | None = None, dense: int = 100, growth: float = 1.0
) -> DataFrame:
    """``rel`` with ``batch_no`` from 1: about ``check_every`` rows to a batch.

    A batch is a hash bucket of the row number, so any prefix of batches is a
    random sample and no sort is needed.  ``order="natural"`` cuts the order of
    row numbers exactly instead and is meant for small relations.
    """
    if order == "natural":
        rank = F.row_number().over(Window.orderBy(ROW))
        return rel.withColumn(BATCH, (F.floor((rank - 1) / F.lit(check_every)) + 1).cast("int"))
    n = rel.count() if rows is None else rows
    batches = max(1, round(n / check_every))
    draw = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), F.col(ROW).cast("string"))), 1, 8), 16, 10).cast("long")
    return rel.withColumn(BATCH, checkpoint(F.pmod(draw, F.lit(batches)) + 1, dense, growth).cast("int"))
