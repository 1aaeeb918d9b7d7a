"""op6: classes of documents whose three-word shingle sets are at least 90 % similar. Tested against brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm.common import table
from keydelta.llm.metric_join import join

NAME = "op6_metric_join"
ORACLE_SQL = None


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(table(spark, sf_dir, "documents"), n=3, percent=90)
