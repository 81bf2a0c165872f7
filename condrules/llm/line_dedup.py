"""Deletion of repeated runs of lines, by winnowing over line hashes.

A *run* is a sequence of lines of one text with at least ``MIN_WORDS`` words in
all; lines without a word are passed over.  A line is deleted when it lies in a
run whose lines also stand, in the same order, at an earlier place: in a
document of smaller ``doc_id``, or further up in its own text.  So the first copy
of everything stays.

1. *Winnow.*  From each line a shortest window reaches that has the words.  The
   least line hash of a window is selected, the first of equal ones; only the
   lines selected by some window are fingerprints.  Copies of a run select the
   same of its lines, hence have a fingerprint in common wherever they stand.
2. *Join positions.*  Fingerprints are aggregated by hash; those that stand at two
   places or more are joined back with their positions.  Text without a copy
   leaves nothing here.
3. *Extend.*  Around each joined position the match is extended both ways: the
   windows that hold it as their fingerprint, and those that end at each line
   after it, are compared by a digest of all their lines.  Overlapping windows
   that stand earlier make up the run, however long.
4. *Delete.*  The first place of a window is an aggregate; at all others its lines
   go.

Positions of a passage are never paired with each other, so a passage in a third
of all documents costs as many rows as it has copies.  Minima are aggregated
before each shuffle.  The joins back meet keys of any weight: keys with more than
one in ``MOST_HOT`` of all rows, of which there are fewer than ``MOST_HOT``, are
broadcast, so no task of the shuffled rest gets more than that share of one key.

Defined results: a null text stays null and has no lines; repeated rows of one
``doc_id`` with one text are one position and are treated alike; rows of one
``doc_id`` with different texts are ordered by a hash of the text; a null
``doc_id`` comes before all others; an empty table gives an empty result; other
columns are passed through.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from condrules.llm.common import fresh, materialise, small_batches, trimmed

MIN_WORDS = 50
#: Keys that may be broadcast in a join back, each above this part of the rows.
MOST_HOT = 20_000

_NO_ID = -(1 << 63)
_HASH = 16


def _forward(sizes: list[int], least: int) -> list[int]:
    """End of the shortest window of ``least`` words from each line, as far as there is one."""
    out: list[int] = []
    stop = total = 0
    for start, size in enumerate(sizes):
        while stop < len(sizes) and total < least:
            total += sizes[stop]
            stop += 1
        if total < least:
            break
        out.append(stop - 1)
        total -= size
    return out


def _backward(sizes: list[int], least: int) -> list[tuple[int, int]]:
    """Shortest windows of ``least`` words that end at each line."""
    out: list[tuple[int, int]] = []
    start = total = 0
    for stop, size in enumerate(sizes):
        total += size
        while total - sizes[start] >= least:
            total -= sizes[start]
            start += 1
        if total >= least:
            out.append((start, stop))
    return out


def selected(hashes: list[bytes], ends: list[int]) -> list[int]:
    """The line that each window ``start .. ends[start]`` selects: least hash, first of equal ones."""
    out: list[int] = []
    rising: deque[int] = deque()
    seen = 0
    for start, end in enumerate(ends):
        while seen <= end:
            while rising and hashes[rising[-1]] > hashes[seen]:
                rising.pop()
            rising.append(seen)
            seen += 1
        while rising[0] < start:
            rising.popleft()
        out.append(rising[0])
    return out


def _mark_of(digest: bytes) -> int:
    return int.from_bytes(digest[:8], "big", signed=True)


_LINES = "k long, mark long, numbers binary, sizes binary, hashes binary, fps array<struct<fp:long,at:int>>"
_LINE_TABLE = pa.schema(
    [("k", pa.int64()), ("mark", pa.int64()), ("numbers", pa.binary()), ("sizes", pa.binary()), ("hashes", pa.binary()),
     ("fps", pa.list_(pa.struct([("fp", pa.int64()), ("at", pa.int32())])))]
)
#: Rows of an output batch are handed on at about this many bytes.
_FLUSH = 4 << 20


def fingerprints(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """The lines of each text by hash, and its fingerprints with their line numbers.

    Texts with fewer words than ``least`` have none and are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, held = [], 0
            for k, mark, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                numbers, sizes, hashes = [], [], []
                for i, line in enumerate(text.as_buffer().to_pybytes().split(b"\n")):
                    words = line.split()
                    if words:
                        numbers.append(i)
                        sizes.append(len(words))
                        hashes.append(xxhash.xxh3_128_digest(b" ".join(words)))
                chosen = sorted(set(selected(hashes, _forward(sizes, least))))
                if chosen:
                    rows.append(
                        {
                            "k": k,
                            "mark": mark,
                            "numbers": np.array(numbers, np.int32).tobytes(),
                            "sizes": np.array(sizes, np.int32).tobytes(),
                            "hashes": b"".join(hashes),
                            "fps": [{"fp": _mark_of(hashes[i]), "at": i} for i in chosen],
                        }
                    )
                    held += 24 * len(numbers)
                if held > _FLUSH:
                    yield pa.RecordBatch.from_pylist(rows, schema=_LINE_TABLE)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema=_LINE_TABLE)

    keyed = small_batches(docs).where("text is not null").select(_key().alias("k"), _mark().alias("mark"), "text")
    return keyed.mapInArrow(trimmed(run), _LINES)


def _key() -> Column:
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID))


def _mark() -> Column:
    return F.xxhash64("text")


_WINDOW = "digest binary, k long, mark long, first int, last int"


def extended(anchored: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """Windows around joined positions: their digest, and their first and last raw line."""
    schema = pa.schema([("digest", pa.binary()), ("k", pa.int64()), ("mark", pa.int64()), ("first", pa.int32()), ("last", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            columns = (batch.column(i).to_pylist() for i in range(6))
            for k, mark, numbers, sizes, joined, anchors in zip(*columns):
                numbers, sizes = np.frombuffer(numbers, np.int32).tolist(), np.frombuffer(sizes, np.int32).tolist()
                hashes = [joined[i : i + _HASH] for i in range(0, len(joined), _HASH)]
                ends, anchors = _forward(sizes, least), set(anchors)
                chosen = selected(hashes, ends)
                # a window that ends at a line has the fingerprint of the one that starts where it starts
                around = {(a, b) for a, b in enumerate(ends)} | set(_backward(sizes, least))
                for a, b in around:
                    if chosen[a] in anchors:
                        digest = xxhash.xxh3_128_digest(joined[a * _HASH : (b + 1) * _HASH])
                        rows.append((digest, k, mark, numbers[a], numbers[b]))
                if len(rows) > 50_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), schema.types)], schema=schema)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), schema.types)], schema=schema)

    given = anchored.select("k", "mark", "numbers", "sizes", "hashes", "anchors")
    return given.mapInArrow(trimmed(run), _WINDOW)


def _joined_back(rows: DataFrame, again: DataFrame, key: str, how: str) -> DataFrame:
    """``rows`` joined with ``again``, one row ``(key, ..., n)`` for each repeated key.

    Heavy keys go by broadcast; there are fewer than ``MOST_HOT`` of them.
    """
    total = again.agg(F.sum("n")).first()[0] or 0
    heavy = F.col("n") * MOST_HOT > total
    hot, cold = F.broadcast(again.where(heavy).drop("n")), again.where(~heavy).drop("n")
    names = F.broadcast(again.where(heavy).select(key))
    return rows.join(hot, key, how).unionByName(rows.join(names, key, "left_anti").join(cold, key, how))


def repeated_spans(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """``k, mark, spans``: raw line numbers, first and last, of later copies."""
    lines = materialise(fingerprints(docs, least), "lines")
    positions = lines.select("k", "mark", F.inline("fps"))
    place = F.struct("k", "mark", "at")
    again = positions.groupBy("fp").agg(F.min(place).alias("a"), F.max(place).alias("b"), F.count(F.lit(1)).alias("n"))
    again = materialise(again.where("a <> b").select("fp", "n"), "fingerprints")
    anchors = _joined_back(positions, again, "fp", "left_semi").groupBy("k", "mark").agg(F.collect_set("at").alias("anchors"))
    around = materialise(extended(lines.drop("fps").join(anchors, ["k", "mark"]), least), "windows")
    start = F.struct("k", "mark", "first")
    heads = around.groupBy("digest").agg(F.min(start).alias("head"), F.max(start).alias("tail"), F.count(F.lit(1)).alias("n"))
    heads = materialise(heads.where("head <> tail").select("digest", "head", "n"), "heads")
    later = _joined_back(around, heads, "digest", "inner").where(start > F.col("head"))
    return later.groupBy("k", "mark").agg(F.collect_set(F.struct("first", "last")).alias("spans"))


_CUT = T.StructType([T.StructField("text", T.StringType()), T.StructField("n_removed", T.LongType())])


@F.pandas_udf(_CUT)
def _cut(text: pd.Series, spans: pd.Series) -> pd.DataFrame:
    out, removed = [], []
    for t, s in zip(text, spans):
        if t is None or s is None:
            out.append(None)
            removed.append(0)
            continue
        lines = t.split("\n")
        kept, at = [], 0
        for first, last in sorted((x["first"], x["last"]) for x in s):
            kept += lines[at:first]
            at = max(at, last + 1)
        kept += lines[at:]
        out.append("\n".join(kept))
        removed.append(len(lines) - len(kept))
    return pd.DataFrame({"text": out, "n_removed": removed})


def _with_cut(docs: DataFrame, least: int) -> tuple[DataFrame, str]:
    """``docs`` and a struct column: the new text (null: unchanged) and lines removed."""
    row, cut = fresh(docs, "row"), fresh(docs, "cut")
    spans = repeated_spans(docs, least)
    held = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(row), _key().alias("k"), _mark().alias("mark"), "text"
    )
    joined = held.join(spans, ["k", "mark"], "left")
    changed = F.when(F.col("spans").isNotNull(), F.col("text"))
    return joined.select(row, _cut(changed, "spans").alias(cut)).select(f"{row}.*", cut), cut


def removals(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """``doc_id, text, n_removed`` of every row: its text after deletion."""
    cut, name = _with_cut(docs.select("doc_id", "text"), least)
    return cut.select(
        "doc_id", F.coalesce(F.col(name)["text"], F.col("text")).alias("text"), F.col(name)["n_removed"].alias("n_removed")
    )


def dedup(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """``docs`` with shortened texts; rows of which no word is left are dropped.

    ``n_chars``, where there is such a column, follows the new text.  Texts that
    had no words before are kept as they are.
    """
    cut, name = _with_cut(docs, least)
    new = F.col(name)["text"]
    gone = new.isNotNull() & ~new.rlike(r"[^\x20\x09-\x0D]")
    left = cut.where(~gone)
    kinds = dict(docs.dtypes)
    columns = []
    for c in docs.columns:
        if c == "text":
            columns.append(F.coalesce(new, F.col("text")).alias(c))
        elif c == "n_chars":
            columns.append(F.when(new.isNull(), F.col(c)).otherwise(F.char_length(new).cast(kinds[c])).alias(c))
        else:
            columns.append(F.col(f"`{c}`"))
    return left.select(*columns)
