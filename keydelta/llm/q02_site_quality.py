"""op2: quality of all documents, sources as hosts and languages as their paths. Tested by held-out accuracy."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.llm import site_quality
from keydelta.llm.common import spill, table
from keydelta.llm.toxicity import held_out

NAME = "op2_site_quality"
ORACLE_SQL = None


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").where(~held_out(F.col("doc_id")))
    model = site_quality.fit(docs, labels)
    own = spill(site_quality.evidence(docs.select("doc_id", "text", F.col("source").alias("host"), F.col("lang").alias("path")), model, ("doc_id", "host", "path")))
    scored = site_quality.shrink(own)
    return scored.select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "p_doc", "p_host", "p_path", "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"), (F.col("score") >= 0.5).alias("kept"),
    )
