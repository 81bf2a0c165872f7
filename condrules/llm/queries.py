"""Registered queries of the corpus operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.llm import (
    bpe_lexicon,
    decontam,
    html_blocks,
    line_dedup,
    ngram_join,
    pii,
    quality,
    sharding,
    token_counts,
    warc,
)
from condrules.llm.common import doc_text, table

Query = Callable[[SparkSession, str], DataFrame]

SHARDS = [f"shard-{i:02d}" for i in range(48)]


def op4_quality_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = quality.verdicts(quality.ledger(table(spark, sf_dir, "documents")))
    return book.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept",
        "failure_bits",
    )


OP4_SQL = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (
  SELECT doc_id, text,
    list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
    list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM t),
win AS (
  SELECT doc_id, i, array_to_string(words[i:i+7], ' ') AS g
  FROM (SELECT doc_id, words, unnest(range(1, len(words) - 6)) AS i FROM w)),
dup AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1),
cov AS (
  SELECT doc_id, count(*) AS n FROM (
    SELECT DISTINCT doc_id, p FROM (SELECT doc_id, unnest(range(i, i + 8)) AS p FROM dup)) GROUP BY doc_id),
m AS (
  SELECT w.doc_id, CAST(len(words) AS BIGINT) AS n_words,
    CAST(length(array_to_string(words, '')) AS BIGINT) AS word_chars,
    CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    CAST(len(lines) AS BIGINT) AS n_lines,
    CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
    CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words
  FROM w LEFT JOIN cov USING (doc_id)),
b AS (
  SELECT *, CAST((CASE WHEN n_words < 20 THEN 1 ELSE 0 END)
    + (CASE WHEN 100 * n_repeat_words > 30 * n_words THEN 2 ELSE 0 END)
    + (CASE WHEN 10 * n_symbols > n_words THEN 4 ELSE 0 END)
    + (CASE WHEN 100 * n_dup_lines > 30 * n_lines THEN 8 ELSE 0 END)
    + (CASE WHEN word_chars < 2 * n_words OR word_chars > 15 * n_words THEN 16 ELSE 0 END) AS BIGINT) AS failure_bits
  FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (failure_bits & 3) <> 0 AS base_failed, failure_bits = 0 AS kept, failure_bits
FROM b
"""


def op9_lookup_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = doc_text(table(spark, sf_dir, "documents")).select("doc_id")
    return sharding.place(docs, "doc_id", SHARDS)


def _op9_sql() -> str:
    owners = ",".join(map(str, sharding.fill_table(SHARDS)))
    return f"""
WITH o AS (SELECT [{owners}] AS owner)
SELECT doc_id, CAST(s AS INTEGER) AS slot, CAST(owner[s + 1] AS INTEGER) AS shard_id
FROM (SELECT doc_id, CAST(('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8)) AS BIGINT) % {sharding.TABLE_SIZE} AS s
      FROM documents), o
"""


def tokenizer_path() -> str:
    """The vocabulary file of the installed package of public tokenizers."""
    from condrules import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.overlaps(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_bpe_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return bpe_lexicon.BpeCodec(docs, tokenizer_path()).round_trip(docs)


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.components_of(table(spark, sf_dir, "documents"))


def op5_line_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(table(spark, sf_dir, "pages"))


def op6_capture_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    captures = warc.Captures.write(table(spark, sf_dir, "pages")).read_all()
    return captures.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP6_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, octet_length(encode(html)) AS n, sha1(html) AS digest FROM p),
h AS (SELECT digest, max(page_id) AS head FROM d WHERE n >= 1000 GROUP BY digest)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d.digest AS payload_digest,
  CASE WHEN head > page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN head > page_id THEN head END AS refers_to
FROM d LEFT JOIN h ON d.digest = h.digest AND n >= 1000
"""


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizer_path())


def op8_pii_deobfuscation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(pii.find(table(spark, sf_dir, "documents")))


def op10_line_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.removals(table(spark, sf_dir, "documents"))


OP10_SQL = r"""
WITH RECURSIVE raw AS (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS no
  FROM documents),
clean AS (
  SELECT doc_id, no, list_filter(regexp_split_to_array(line, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM raw),
l AS (
  SELECT doc_id, no, array_to_string(w, ' ') AS line, len(w) AS n,
    row_number() OVER (PARTITION BY doc_id ORDER BY no) AS i
  FROM clean WHERE len(w) > 0),
c AS (SELECT *, sum(n) OVER (PARTITION BY doc_id ORDER BY i) AS upto FROM l),
span AS (
  SELECT a.doc_id, a.i AS i, min(b.i) AS j FROM c a JOIN c b ON a.doc_id = b.doc_id AND b.i >= a.i
    AND b.upto - a.upto + a.n >= 50 GROUP BY a.doc_id, a.i
  UNION
  SELECT b.doc_id, max(a.i) AS i, b.i AS j FROM c a JOIN c b ON a.doc_id = b.doc_id AND b.i >= a.i
    AND b.upto - a.upto + a.n >= 50 GROUP BY b.doc_id, b.i),
win AS (
  SELECT s.doc_id, s.i, s.j, string_agg(c.line, chr(10) ORDER BY c.i) AS body, min(c.no) AS first, max(c.no) AS last
  FROM span s JOIN c ON c.doc_id = s.doc_id AND c.i BETWEEN s.i AND s.j GROUP BY s.doc_id, s.i, s.j),
later AS (
  SELECT doc_id, first, last FROM (
    SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, first) AS r FROM win) WHERE r > 1),
gone AS (SELECT DISTINCT raw.doc_id, raw.no FROM raw JOIN later ON raw.doc_id = later.doc_id AND raw.no BETWEEN first AND last),
kept AS (
  SELECT raw.doc_id, coalesce(string_agg(CASE WHEN gone.no IS NULL THEN line END, chr(10) ORDER BY raw.no), '') AS text,
    CAST(count(gone.no) AS BIGINT) AS n_removed
  FROM raw LEFT JOIN gone ON raw.doc_id = gone.doc_id AND raw.no = gone.no GROUP BY raw.doc_id)
SELECT doc_id, text, n_removed FROM kept
"""


def queries() -> dict[str, Query]:
    return {
        "op10_line_winnowing": op10_line_winnowing,
        "op1_spaced_seeds": op1_spaced_seeds,
        "op2_bpe_lexicon": op2_bpe_lexicon,
        "op3_ngram_jaccard": op3_ngram_jaccard,
        "op5_line_blocks": op5_line_blocks,
        "op6_capture_index": op6_capture_index,
        "op7_token_counts": op7_token_counts,
        "op4_quality_ledger": op4_quality_ledger,
        "op8_pii_deobfuscation": op8_pii_deobfuscation,
        "op9_lookup_sharding": op9_lookup_sharding,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op10_line_winnowing": OP10_SQL,
        "op4_quality_ledger": OP4_SQL,
        "op6_capture_index": OP6_SQL,
        "op9_lookup_sharding": _op9_sql(),
    }
