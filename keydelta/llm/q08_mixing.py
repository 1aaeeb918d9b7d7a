"""op8: the mix of all documents to the sources' target sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm.common import table
from keydelta.llm.mixing import mix

NAME = "op8_mixing"


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


ORACLE_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
    -ln((CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'null') || '/mix'), 1, 12) AS BIGINT) + 0.5::DOUBLE) / 281474976710656.0::DOUBLE)
      * (1.0::DOUBLE + least(2.0::DOUBLE, 20.0::DOUBLE * (length(coalesce(text, '')) - length(translate(coalesce(text, ''), '#*$%&|<>', '')))
         / greatest(length(coalesce(text, '')), 1))) AS key
  FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
    [5, 2, 1][((row_number() OVER (ORDER BY source COLLATE C NULLS LAST) - 1) % 3 + 1)::INT]::BIGINT AS w
  FROM d GROUP BY source
), fill(round, capped, remaining, weights) AS (
  SELECT 0, []::VARCHAR[], CAST(sum(source_size) AS BIGINT), CAST(sum(w) AS BIGINT) FROM s
  UNION ALL
  SELECT round + 1, list_concat(capped, now.names), remaining - now.cut, weights - now.w
  FROM fill, LATERAL (
    SELECT list(coalesce('x' || source, 'n')) AS names, CAST(sum(3 * source_size) AS BIGINT) AS cut, CAST(sum(w) AS BIGINT) AS w
    FROM s WHERE NOT list_contains(capped, coalesce('x' || source, 'n')) AND 3 * source_size * weights <= s.w * remaining
  ) now
  WHERE now.names IS NOT NULL AND weights > now.w
), done AS (SELECT * FROM fill ORDER BY round DESC LIMIT 1
), t AS (
  SELECT source, source_size,
    CASE WHEN list_contains(capped, coalesce('x' || source, 'n')) THEN 3.0::DOUBLE * source_size
         ELSE least(3.0::DOUBLE * source_size, (w * remaining)::DOUBLE / weights::DOUBLE) END AS target
  FROM s, done
), e AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS epochs FROM t
), o AS (
  SELECT d.*, source_size, target, epochs, target - epochs * source_size AS rest,
    coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
  FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source
)
SELECT doc_id, size, source_size, target,
  CAST(size * (epochs + CASE WHEN before < rest AND before + size / 2.0::DOUBLE <= rest THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM o
"""
