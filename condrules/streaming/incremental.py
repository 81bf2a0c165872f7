"""Discovery over a stream: counts are merged batch by batch, rows are not kept."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.operators import refine, stats
from condrules.operators.counts import ITEMS, item_counts, patterns_of
from condrules.operators.settle import settled
from condrules.params import DiscoveryParams


_VALUES = "batch_no int, attr string, value string, n long"
_PAIRS = "batch_no int, a string, b string, va string, vb string, n long"


class IncrementalDiscovery:
    """Refines rules with every micro-batch; use as ``foreachBatch`` function.

    Candidates come from a sample relation given at the start.  What is kept, in
    the folder ``path``, are counts of values, pairs and sets of conditions, of
    which each batch writes its own part once, and the rules' states, which are
    bounded by the parameters.  A batch that is delivered again is passed over.
    """

    def __init__(self, spark: SparkSession, context: refine.Context, path: str):
        self.spark, self.context, self.path = spark, context, path
        self.version = -1
        self.versions: list[int] = []
        self.active: int | None = None
        self.now: refine.Context | None = None

    def _read(self, what: str, ddl: str) -> DataFrame:
        """What all batches so far have added; each wrote its own part once."""
        parts = [f"{self.path}/{what}/{v}" for v in self.versions]
        return self.spark.read.schema(ddl).parquet(*parts) if parts else self.spark.createDataFrame([], ddl)

    def _add(self, what: str, part: DataFrame, batch_id: int) -> None:
        part.write.mode("overwrite").parquet(f"{self.path}/{what}/{batch_id}")

    def __call__(self, rows: DataFrame, batch_id: int) -> None:
        if batch_id <= self.version or rows.isEmpty():
            return
        ctx = self.context
        batch = rows.withColumn(stats.BATCH, F.lit(batch_id + 1))
        kept = [c for _, c in ctx.combos]
        attrs = sorted({a for c in kept for a in c})
        pairs = sorted({(a, b) for c in kept for a in c for b in c if a < b})
        self._add("values", stats.value_counts(batch, attrs, by_batch=True), batch_id)
        self._add("pairs", stats.pair_counts(batch, pairs, by_batch=True), batch_id)
        self._add("items", item_counts(batch, kept, ctx.constants), batch_id)
        before, self.versions = self.version, [*self.versions, batch_id]
        values, both = self._read("values", _VALUES), self._read("pairs", _PAIRS)
        own = values.where(F.col("attr") == attrs[0]).groupBy(stats.BATCH).agg(F.sum("n").alias("n"))
        sizes = settled(stats.sizes_of(own))
        numbers, seen = map(list, zip(*sorted(tuple(r) for r in sizes.collect())))
        entropy: dict[str, list[float]] = {}
        for r in stats.prefix_bits(values, ["attr"], ["value"], sizes).orderBy("attr", stats.BATCH).collect():
            entropy.setdefault(r["attr"], []).append(r["bits"])
        joint: dict[tuple[str, str], list[float]] = {}
        for r in stats.prefix_bits(both, ["a", "b"], ["va", "vb"], sizes).orderBy("a", "b", stats.BATCH).collect():
            joint.setdefault((r["a"], r["b"]), []).append(r["bits"])
        self.now = replace(ctx, batches=numbers, rows_seen=seen, entropy=entropy, joint=joint)
        states = self._states(before)
        out = states.groupBy("rhs").cogroup(self._patterns().groupBy("rhs")).applyInArrow(
            refine.grouped_wave(self.now, len(numbers) - 1), refine.WAVE
        )
        self._add("states", out, batch_id)
        self.version = batch_id
        self.active = self._states(batch_id).agg(F.sum("n_active")).first()[0]

    def _states(self, version: int) -> DataFrame:
        if version < 0:
            return self.spark.createDataFrame([], refine.WAVE)
        return self.spark.read.schema(refine.WAVE).parquet(f"{self.path}/states/{version}")

    def _patterns(self) -> DataFrame:
        return patterns_of(self._read("items", ITEMS), self.context.constants, len(self.context.combos[0][1]))

    @property
    def finished(self) -> bool:
        """Whether no rule is open any more, so that the query can be stopped."""
        return self.active == 0

    def rules(self) -> DataFrame:
        """Rules as of the last batch."""
        return self._states(self.version).groupBy("rhs").cogroup(self._patterns().groupBy("rhs")).applyInArrow(
            refine.grouped_finish(self.now), refine.REFINED
        )


def start_context(sample: DataFrame, params: DiscoveryParams) -> refine.Context:
    """Combinations and constants from a sample of the stream."""
    from condrules.plans.discover import prepare

    _, context = prepare(sample, params)
    return context
