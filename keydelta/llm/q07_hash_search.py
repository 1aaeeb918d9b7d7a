"""op7: the five nearest vectors of every fiftieth. Tested for recall against brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm.common import table
from keydelta.llm.hash_search import search

NAME = "op7_hash_search"
ORACLE_SQL = None


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), lambda vec_id: vec_id % 50 == 0)
