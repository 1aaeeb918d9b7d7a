"""op5: the quality rules over all documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm.common import table
from keydelta.llm.quality_rules import STOP_WORDS, apply_rules

NAME = "op5_quality_rules"


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return apply_rules(table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failed_rules"
    )


_STOP = ", ".join(f"'{w}'" for w in dict.fromkeys(STOP_WORDS))

ORACLE_SQL = rf"""
WITH docs AS (
  SELECT doc_id, row_number() OVER () AS rid, coalesce(text, '') AS t,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM documents
), windows AS (
  SELECT rid, i, ws[i : i + 4] AS w FROM (SELECT rid, ws, unnest(range(1, len(ws) - 3)) AS i FROM docs)
), again AS (
  SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, w) AS c FROM windows) WHERE c > 1
), rep AS (
  SELECT rid, count(*) AS n FROM (SELECT DISTINCT rid, i + k AS p FROM again, range(5) r(k)) GROUP BY rid
), m AS (
  SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words,
         CAST(length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
         CAST(length(t) - length(translate(t, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
         CAST(len(ls) AS BIGINT) AS n_lines, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words,
         len(list_filter(ws, lambda x: list_contains([{_STOP}], lower(x)))) AS n_stop
  FROM docs d LEFT JOIN rep ON d.rid = rep.rid
), v AS (
  SELECT *, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed,
         greatest(n_words, 1)::DOUBLE AS nw, greatest(n_lines, 1)::DOUBLE AS nl FROM m
), f AS (
  SELECT *, array_to_string(list_filter([
    CASE WHEN word_chars / nw < 2.0 OR word_chars / nw > 20.0 THEN 'mean_word_length' END,
    CASE WHEN n_symbols / nw > 0.1 THEN 'symbol_ratio' END,
    CASE WHEN n_stop / nw < 0.005 AND n_words >= 60 THEN 'stop_words' END,
    CASE WHEN n_dup_lines / nl > 0.3 THEN 'duplicate_lines' END,
    CASE WHEN n_words / nl < 1.5 AND n_words >= 50 THEN 'line_length' END], lambda x: x IS NOT NULL), ',') AS failed_rules FROM v
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       (NOT base_failed AND failed_rules = '') AS kept, failed_rules
FROM f
"""
