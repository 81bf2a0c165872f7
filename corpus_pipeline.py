"""A corpus pipeline of five stages: rules, lines, near copies, benchmark, tokens.

Each stage takes ``(spark, docs, sf_dir)`` and works on all rows that the stage
before it kept.  All but the last return the columns of ``documents``.

=====================  ========================================================
quality_rules          rejects documents under the default policy
line_dedup             deletes later copies of runs of 50 words and more; drops
                       documents of which nothing is left
near_duplicates        keeps the document of smallest id of each component
decontamination        drops documents that overlap with a benchmark item
bpe_encoding           ids of each text, its token count, and whether decoding
                       gives the text back
=====================  ========================================================
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from condrules.llm import bpe_lexicon, decontam, line_dedup, ngram_join, quality
from condrules.llm.common import materialise, table
from condrules.llm.queries import tokenizer_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.apply_policy(docs)


def line_deduplication(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def bpe_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, n_tokens, ids, decodes`` of every row of ``docs``."""
    return bpe_lexicon.BpeCodec(docs, tokenizer_path()).encode_checked(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_deduplication),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("bpe_encoding", bpe_encoding),
]

#: No stage after the first two is expressible in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each is written before the next reads it."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    name, last = STAGES[-1]
    return last(spark, docs, sf_dir)
