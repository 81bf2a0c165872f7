"""Quality rules as a bitmask ledger.

Every rule is evaluated once for each document.  Its outcome is one bit of
``failure_bits``; the measurements it used stay beside it.  A *policy* is a
versioned mask: a document is rejected when it fails any rule of the mask, so
trying another policy never reads a text again.  Ablations (how many documents
a rule alone rejects) are counts over the at most ``2 ** len(RULES)`` distinct
masks, aggregated before the shuffle.

Only built-in functions run here.  Repeated eight-word windows are found inside
the row: words are hashed once, windows of 2, 4 and 8 words are combined by
doubling, and only a text in which two window hashes are equal is examined
further.

Defined results: a null text counts as empty (no words, base rules fail); tied
or repeated rows are treated one by one; an empty table gives an empty result;
further columns of the input, whatever their names, are passed through by
``apply_policy`` and ignored by ``ledger``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import BLANK, doc_text

WINDOW = 8
#: Bit number of each rule; numbers are never reused.
RULES = {
    "too_few_words": 0,
    "repeated_windows": 1,
    "symbol_ratio": 2,
    "duplicate_lines": 3,
    "word_length": 4,
}
BASE = ("too_few_words", "repeated_windows")
#: Policy version -> rules that reject.
POLICIES = {
    1: BASE,
    2: (*BASE, "symbol_ratio", "duplicate_lines", "word_length"),
}
DEFAULT_POLICY = 2


def mask_of(rules) -> int:
    return sum(1 << RULES[r] for r in rules)


def _parted(arr: str, by: int) -> tuple[Column, Column]:
    """An array without its last ``by`` elements, and without its first."""
    size = F.size(arr) - F.lit(by)
    return F.slice(arr, F.lit(1), size), F.slice(arr, F.lit(by + 1), size)


def _doubled(arr: str, by: int) -> Column:
    left, right = _parted(arr, by)
    return F.when(
        F.size(arr) > by, F.zip_with(left, right, lambda a, b: F.xxhash64(a, b))
    ).otherwise(F.array().cast("array<bigint>"))


def _measured(texts: DataFrame) -> DataFrame:
    """The measurements of rows ``(k, text)``; ``k`` may be of any type."""
    split = texts.select(
        "k",
        F.coalesce(F.col("text"), F.lit("")).alias("text"),
    ).select(
        "k",
        "text",
        F.array_remove(F.split("text", f"[{BLANK}]+", -1), "").alias("words"),
        F.filter(F.split("text", "\n", -1), lambda x: x.rlike(f"[^{BLANK}]")).alias("lines"),
    )
    own = ["k", "n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines"]
    w1 = split.select(
        "k",
        F.size("words").cast("long").alias("n_words"),
        F.char_length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.regexp_count("text", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.transform("words", lambda w: F.xxhash64(w)).alias("w1"),
    )
    w2 = w1.select(*own, _doubled("w1", 1).alias("w2"))
    w4 = w2.select(*own, _doubled("w2", 2).alias("w4"))
    w8 = w4.select(*own, _doubled("w4", 4).alias("w8"))
    at = F.zip_with(
        F.col("w8"), F.sequence(F.lit(0), F.size("w8") - 1), lambda h, p: F.struct(h.alias("h"), p.alias("p"))
    )
    some = F.size(F.array_distinct("w8")) < F.size("w8")
    ranked = w8.select(*own, F.when(some, F.sort_array(at)).alias("at"))
    left, right = _parted("at", 1)
    none = F.array().cast("array<int>")
    twins = F.flatten(
        F.zip_with(left, right, lambda a, b: F.when(a["h"] == b["h"], F.array(a["p"], b["p"])).otherwise(none))
    )
    starts = ranked.select(
        *own, F.when(F.col("at").isNotNull(), F.sort_array(F.array_distinct(twins))).alias("hit")
    )
    left, right = _parted("hit", 1)
    gaps = F.zip_with(left, right, lambda a, b: F.least(F.lit(WINDOW), b - a))
    total = F.aggregate(gaps, F.lit(WINDOW).cast("long"), lambda s, g: s + g.cast("long"))
    return starts.select(
        *own, F.when(F.size("hit") > 0, total).otherwise(F.lit(0).cast("long")).alias("n_repeat_words")
    )


def measure(docs: DataFrame) -> DataFrame:
    """``doc_id`` and the measurements of each row of ``docs``."""
    return _measured(doc_text(docs).withColumnRenamed("doc_id", "k")).withColumnRenamed("k", "doc_id")


def _bit(rule: str, failed: Column) -> Column:
    return F.when(failed, F.lit(1 << RULES[rule]).cast("long")).otherwise(F.lit(0).cast("long"))


def _with_bits(measured: DataFrame) -> DataFrame:
    n = F.col("n_words")
    bits = (
        _bit("too_few_words", n < 20)
        .bitwiseOR(_bit("repeated_windows", 100 * F.col("n_repeat_words") > 30 * n))
        .bitwiseOR(_bit("symbol_ratio", 10 * F.col("n_symbols") > n))
        .bitwiseOR(_bit("duplicate_lines", 100 * F.col("n_dup_lines") > 30 * F.col("n_lines")))
        .bitwiseOR(_bit("word_length", (F.col("word_chars") < 2 * n) | (F.col("word_chars") > 15 * n)))
    )
    return measured.select("*", bits.alias("failure_bits"))


def ledger(docs: DataFrame) -> DataFrame:
    """Measurements and ``failure_bits`` of every document."""
    return _with_bits(measure(docs))


def verdicts(book: DataFrame, policy: int = DEFAULT_POLICY) -> DataFrame:
    """A ledger with ``base_failed`` and ``kept`` under a policy version."""
    bits = F.col("failure_bits")
    base = bits.bitwiseAND(F.lit(mask_of(BASE)).cast("long")) != 0
    bad = bits.bitwiseAND(F.lit(mask_of(POLICIES[policy])).cast("long")) != 0
    return book.select("*", base.alias("base_failed"), (~(base | bad)).alias("kept"))


def ablation(book: DataFrame, policy: int = DEFAULT_POLICY) -> DataFrame:
    """For each rule of a policy: documents it fails, and those it alone rejects."""
    mask = mask_of(POLICIES[policy])
    masks = book.groupBy(
        F.col("failure_bits").bitwiseAND(F.lit(mask).cast("long")).alias("bits")
    ).agg(F.count(F.lit(1)).alias("n"))
    rules = F.array(
        *[F.struct(F.lit(r).alias("rule"), F.lit(1 << RULES[r]).cast("long").alias("bit")) for r in POLICIES[policy]]
    )
    each = masks.select("bits", "n", F.inline(rules))
    has = F.col("bits").bitwiseAND(F.col("bit")) != 0
    return each.groupBy("rule").agg(
        F.sum(F.when(has, F.col("n")).otherwise(0)).alias("n_failed"),
        F.sum(F.when(has & (F.bit_count("bits") == 1), F.col("n")).otherwise(0)).alias("n_only"),
    )


def apply_policy(docs: DataFrame, policy: int = DEFAULT_POLICY) -> DataFrame:
    """The rows of ``docs`` that a policy keeps, with all their columns.

    The row travels as one struct past the measurements, so no join is needed
    and repeated ``doc_id`` values are judged row by row.
    """
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    book = _with_bits(_measured(docs.select(row.alias("k"), F.col("text"))))
    # A filter moves below a projection unless a column of it is not
    # deterministic; below the measurements the test would spell them out once
    # for each of their uses.  The partition number is such a column.
    kept = F.when(F.spark_partition_id() >= 0, F.col("kept"))
    return verdicts(book, policy).select("k", kept.alias("kept")).where("kept").select("k.*")
