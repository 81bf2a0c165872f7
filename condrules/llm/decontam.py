"""Benchmark decontamination by spaced-seed hashing.

Tokens are lower-cased words without punctuation at their ends.  A *seed* is a
fixed mask over a stretch of tokens that looks at some positions and ignores the
others, so a substituted token between them changes nothing.  All seeds of the
benchmark are hashed; a document's seeds are joined with them by hash; around a
hit, document and item are laid on each other at the hit's offset.  They overlap
if ``PERCENT`` of the item's tokens match, or if the best stretch, in which a
substitution costs as much as two matches, has ``MIN_TOKENS`` matching tokens.

Besides three masks over 13 tokens, windows are hashed: of a whole item up to
``LONGEST`` tokens, and of every ``LONGEST`` tokens of a longer one.  Positions of
a window fall into ``PARTS`` parts and each mask leaves out as many parts as
tokens may differ, so a window of which ``PERCENT`` match is always hit; its
other tokens may be substituted or lie beyond the document's ends.  Longer
stretches that are thinner in each of their windows are hit by chance only.

The benchmark is read in blocks of at most ``BLOCK_CHARS`` characters, each of
which is broadcast; a larger benchmark takes more passes, never a larger
broadcast.  Documents are never shuffled.  Only stretches in which every token
looked at belongs to the benchmark's vocabulary are hashed.

Defined results: null texts and items have no tokens; items under ``SHORTEST``
tokens are too short to be evidence and match nothing; of equal overlaps with
one item the first in the document is reported; repeated items are reported
each; repeated documents likewise; an empty benchmark leaves all documents; an
empty table gives an empty result; other columns are passed through by ``clean``.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import doc_text, sliced, small_batches, trimmed

#: Positions that a mask looks at.
MASKS = (
    (0, 1, 3, 4, 6, 7, 10, 11),
    (0, 1, 2, 5, 7, 8, 10, 12),
    (0, 2, 3, 5, 8, 9, 10, 11),
)
SPAN = 1 + max(map(max, MASKS))
SHORTEST = 5
MIN_TOKENS = 13
#: Share of an item, as a fraction of 100, that is an overlap.
PERCENT = 80
PENALTY = 2
#: Tokens of the longest window, and the parts its positions fall into.
LONGEST = 16
PARTS = 5
#: Unknown tokens between two texts, more than a window may lack.
GAP = 4
BLOCK_CHARS = 16 << 20
#: Bytes of text that are compared at once.
SLICE = 8 << 20
#: Pairs of runs that are laid on each other at once.
PAIRS = 1 << 20
PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"

_U = np.uint64


def tokens_of(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All tokens of some texts in a row, and the text that each belongs to."""
    words = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    flat = pc.ascii_trim(words.flatten(), PUNCTUATION)
    owner = pc.list_parent_indices(words)
    real = pc.greater(pc.binary_length(flat), 0)
    return flat.filter(real), owner.filter(real).to_numpy(zero_copy_only=False)


def _hash(ids: np.ndarray, starts: np.ndarray, mask: tuple[int, ...], salt: int) -> np.ndarray:
    h = np.full(len(starts), salt + 1, _U)
    for o in mask:
        h = (h ^ (h >> _U(31))) * _U(0x9E3779B97F4A7C15) + ids[starts + o].astype(_U)
    return (h ^ (h >> _U(33))) * _U(0xD6E8FEB86659FD93)


def needed(n: int) -> int:
    """Matching tokens that make an overlap with an item of ``n``."""
    return -(-PERCENT * n // 100)


def window_masks(n: int) -> list[tuple[int, ...]]:
    """Masks over ``n`` tokens, one of which misses any ``n - needed(n)`` of them."""
    return [tuple(o for o in range(n) if o % PARTS not in gone) for gone in combinations(range(PARTS), n - needed(n))]


def _ranges_of(rows: np.ndarray) -> np.ndarray:
    """Ranges of diagonals of each text and item, those that touch as one."""
    if not len(rows):
        return rows
    rows = rows[np.lexsort((rows[:, 2], rows[:, 1], rows[:, 0]))]
    pair = np.cumsum(np.any(np.diff(rows[:, :2], axis=0, prepend=rows[:1, :2] - 1) != 0, axis=1))
    # the furthest end so far within the pair, by shifting every pair beyond the one before it
    low = rows[:, 2].min()
    width = rows[:, 3].max() - low + 2
    furthest = np.maximum.accumulate(rows[:, 3] - low + pair * width) - pair * width + low
    new = np.ones(len(rows), bool)
    new[1:] = (pair[1:] != pair[:-1]) | (rows[1:, 2] > furthest[:-1] + 1)
    head = np.flatnonzero(new)
    last = np.append(head[1:], len(rows)) - 1
    return np.column_stack([rows[head, :3], furthest[last]])


def _merged(rows: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """Every text, item and diagonal once, in order."""
    for text, item, first, last in _ranges_of(rows).tolist():
        for shift in range(first, last + 1):
            yield text, item, shift


class SeedIndex:
    """Hashed seeds of one block of the benchmark."""

    def __init__(self, items: list[tuple[int, str]]):
        texts = pa.array([t or "" for _, t in items], pa.string())
        flat, owner = tokens_of(texts)
        self.vocabulary = flat.unique()
        ids = pc.index_in(flat, self.vocabulary).to_numpy(zero_copy_only=False).astype(np.int32) + 1
        ends = np.cumsum(np.bincount(owner, minlength=len(items))) if len(items) else np.empty(0, int)
        self.item_ids = [i for i, _ in items]
        self.tokens = np.split(ids, ends[:-1]) if len(items) else []
        windows = sorted({min(len(t), LONGEST) for t in self.tokens if len(t) >= SHORTEST})
        # the window of each mask, or 0
        self.masks = [*((mask, 0) for mask in MASKS), *((mask, n) for n in windows for mask in window_masks(n))]
        hashes, items_at, places = [], [], []
        for i, t in enumerate(self.tokens):
            for m, (mask, window) in enumerate(self.masks):
                fits = min(len(t), LONGEST) == window if window else len(t) >= SPAN
                if fits:
                    starts = np.arange(len(t) - (window or max(mask) + 1) + 1)
                    hashes.append(_hash(t, starts, mask, m))
                    items_at.append(np.full(len(starts), i))
                    places.append(starts)
        joined = [np.concatenate(x) if x else np.empty(0, int) for x in (hashes, items_at, places)]
        order = np.argsort(joined[0], kind="stable")
        self.hashes, items, places = (x[order] for x in joined)
        # equal seeds in a row of an item are kept as one run
        new = np.ones(len(items), bool)
        new[1:] = (self.hashes[1:] != self.hashes[:-1]) | (items[1:] != items[:-1]) | (places[1:] != places[:-1] + 1)
        head = np.flatnonzero(new)
        self.run_hash, self.run_item, self.run_place = self.hashes[head], items[head], places[head]
        self.run_size = np.diff(head, append=len(items))

    def overlaps(self, texts: pa.Array) -> list[tuple[int, int, int, int, int]]:
        """``(text, item, matches, substitutions, first token)`` of each overlap."""
        if not len(self.hashes):
            return []
        flat, owner = tokens_of(texts)
        found = pc.index_in(flat, self.vocabulary)
        ids = pc.fill_null(found, -1).to_numpy(zero_copy_only=False).astype(np.int32) + 1
        known = ids > 0
        # with unknown tokens around each text, for windows that reach over its ends
        before = GAP * (owner + 1)
        padded = np.zeros(len(ids) + GAP * (len(texts) + 1), np.int32)
        padded[np.arange(len(ids)) + before] = ids
        padded_owner = np.zeros(len(padded), np.int64)
        padded_owner[np.arange(len(ids)) + before] = owner
        filled = np.concatenate([[0], np.cumsum(padded > 0)])
        near: dict[int, np.ndarray] = {}
        diagonals = [np.empty((0, 4), np.int64)]
        for m, (mask, window) in enumerate(self.masks):
            if window:
                if window not in near:
                    near[window] = np.flatnonzero(filled[window:] - filled[:-window] >= needed(window))
                starts = near[window]
                every = padded[starts + mask[0]] > 0
                for o in mask[1:]:
                    every &= padded[starts + o] > 0
                starts = starts[every]
                seeds = _hash(padded, starts, mask, m)
                text = padded_owner[starts + window // 2]
                starts = starts - GAP * (text + 1)
            else:
                size = max(0, len(ids) - max(mask))
                every = owner[:size] == owner[max(mask) :]
                for o in mask:
                    every &= known[o : o + size]
                starts = np.flatnonzero(every)
                seeds = _hash(ids, starts, mask, m)
                text = owner[starts]
            diagonals.append(self._diagonals(seeds, text, starts))
        ends = np.searchsorted(owner, np.arange(len(texts) + 1))
        best: dict[tuple[int, int], tuple[int, int, int]] = {}
        for text, item, shift in _merged(np.concatenate(diagonals)):
            before = best.get((text, item), (0,))[0]
            if before == len(self.tokens[item]):  # no later place can match more
                continue
            got = self._stretch(ids, int(ends[text]), int(ends[text + 1]), item, shift)
            if got and got[0] > before:
                best[text, item] = got
        return [(text, self.item_ids[item], *got) for (text, item), got in sorted(best.items())]

    def _diagonals(self, seeds: np.ndarray, text: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """``text, item, first shift, last shift`` of hits, neighbours merged before they are kept.

        Equal seeds in a row, of a text or of an item, are one run; two runs meet on
        a range of diagonals.  Runs are paired in blocks, each merged at once.
        """
        if not len(seeds):
            return np.empty((0, 4), np.int64)
        new = np.ones(len(seeds), bool)
        new[1:] = (seeds[1:] != seeds[:-1]) | (text[1:] != text[:-1]) | (starts[1:] != starts[:-1] + 1)
        head = np.flatnonzero(new)
        size = np.diff(head, append=len(seeds))
        low = np.searchsorted(self.run_hash, seeds[head], "left")
        times = np.searchsorted(self.run_hash, seeds[head], "right") - low
        hit = times > 0
        head, size, low, times = head[hit], size[hit], low[hit], times[hit]
        out, at = [np.empty((0, 4), np.int64)], 0
        upto = np.cumsum(times)
        while at < len(head):
            stop = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + PAIRS, "right")))
            for first in range(0, int(times[at]) if stop == at + 1 else 1, PAIRS):
                t = np.minimum(times[at:stop] - first, PAIRS)
                h = np.repeat(np.arange(at, stop), t)
                e = np.repeat(low[at:stop] + first - np.cumsum(t) + t, t) + np.arange(len(h))
                begin, place = starts[head[h]], self.run_place[e]
                out.append(
                    _ranges_of(
                        np.column_stack(
                            [text[head[h]], self.run_item[e], begin - place - self.run_size[e] + 1, begin + size[h] - 1 - place]
                        )
                    )
                )
            at = stop
        return _ranges_of(np.concatenate(out))

    def _stretch(self, ids: np.ndarray, start: int, stop: int, item: int, shift: int):
        """The best stretch where ``item`` lies at ``shift``, if it is long enough."""
        own = self.tokens[item]
        a, b = max(start, shift), min(stop, shift + len(own))
        same = ids[a:b] == own[a - shift : b - shift]
        if same.sum() >= needed(len(own)):
            hit = np.flatnonzero(same)
            first, last = int(hit[0]), int(hit[-1]) + 1
        else:
            score = np.concatenate([[0], np.cumsum(np.where(same, 1, -PENALTY))])
            gain = score - np.minimum.accumulate(score)
            last = int(np.argmax(gain))
            first = int(np.argmin(score[: last + 1]))
            if same[first:last].sum() < MIN_TOKENS:
                return None
        matches = int(same[first:last].sum())
        return matches, last - first - matches, a + first - start


def _blocks(benchmark: DataFrame) -> Iterator[SeedIndex]:
    """Indexes over the benchmark, each of a bounded part."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    total = items.agg(F.sum(F.char_length("text")), F.max(F.char_length("text"))).first()
    if not total[0]:
        return
    n = 1 + 2 * (total[0] // BLOCK_CHARS)
    for b in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == b)
        rows = part.collect()
        if sum(len(r["text"]) for r in rows) > BLOCK_CHARS + total[1] * len(rows) // 2 and len(rows) > 1:
            raise ValueError("a block of the benchmark is too uneven to be broadcast")
        yield SeedIndex([(r["item_id"], r["text"]) for r in rows])


_FOUND = "doc_id long, item_id long, n_match long, n_substituted long, first_token long"


def overlaps(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row for each document and item that overlap; the longest stretch."""
    texts = doc_text(docs)
    out = None
    for index in _blocks(benchmark):
        shipped = docs.sparkSession.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shipped=shipped) -> Iterator[pa.RecordBatch]:
            seeds = shipped.value
            for batch in batches:
                for part in sliced(batch, 1, SLICE):
                    ids = part.column(0).to_pylist()
                    rows = [(ids[t], *rest) for t, *rest in seeds.overlaps(part.column(1))]
                    if rows:
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(c, pa.int64()) for c in zip(*rows)],
                            names=["doc_id", "item_id", "n_match", "n_substituted", "first_token"],
                        )

        found = texts.mapInArrow(trimmed(run), _FOUND)
        out = found if out is None else out.unionByName(found)
    return docs.sparkSession.createDataFrame([], _FOUND) if out is None else out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs`` that overlap with no item, with all their columns."""
    at = small_batches(docs).columns.index("text")
    for index in _blocks(benchmark):
        shipped = docs.sparkSession.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shipped=shipped) -> Iterator[pa.RecordBatch]:
            seeds = shipped.value
            for batch in batches:
                for part in sliced(batch, at, SLICE):
                    keep = np.ones(part.num_rows, bool)
                    for text, *_ in seeds.overlaps(pc.fill_null(part.column(at), "")):
                        keep[text] = False
                    yield part.filter(pa.array(keep))

        docs = docs.mapInArrow(trimmed(run), docs.schema)
    return docs
