"""Token counts by heap-and-linked-list byte-pair merging.

A pre-token starts as one symbol for each byte.  Adjacent pairs that have a
merge rule wait in a heap; popping the lowest rank joins two neighbours of a
linked list.  The count is the symbols at the start less the merges, and no ids
are produced.  Counts of pre-tokens are kept in a memo of bounded size in each
worker, so a frequent word is merged once for each refill.

Map-only: no shuffle, and memory of one Arrow batch plus the memo.  Defined
results: a null or empty text has 0 bytes and 0 tokens; repeated rows are
counted each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from condrules.llm.bpe_rules import BpeRules, read_file
from condrules.llm.common import doc_text, trimmed

LIMIT = 1024
#: Pre-tokens remembered by one worker before it starts anew.
MEMO = 400_000


class _Counts(dict):
    """Pre-token -> tokens; computed when first asked for."""

    def __init__(self, rules: BpeRules):
        super().__init__()
        self.rules = rules
        self.refill()

    def refill(self) -> None:
        self.clear()
        self.update(dict.fromkeys(self.rules.special, 1))

    def __missing__(self, piece: str) -> int:
        n = self.rules.merge_count(piece.encode())
        if len(piece) <= 64:  # a long run of letters is unlikely to come again
            self[piece] = n
        return n


def count_tokens(docs: DataFrame, tokenizer_path: str, limit: int = LIMIT) -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` of every row of ``docs``."""
    shipped = docs.sparkSession.sparkContext.broadcast(read_file(tokenizer_path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = _Counts(BpeRules(shipped.value))
        pieces, get = counts.rules.pieces, counts.__getitem__
        for batch in batches:
            n_bytes, n_tokens = [], []
            for value in batch.column(1):
                text = value.as_py()
                n_bytes.append(len(text.encode()))
                n_tokens.append(sum(map(get, pieces(text))))
                if len(counts) > MEMO:
                    counts.refill()
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array(n_bytes, pa.int64()),
                    pa.array(n_tokens, pa.int64()),
                    pa.array([n > limit for n in n_tokens], pa.bool_()),
                ],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return doc_text(docs).mapInArrow(trimmed(run), "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
