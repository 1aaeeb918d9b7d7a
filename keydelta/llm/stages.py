"""The corpus pipeline: toxicity, near duplicates, secrets, the mix, and piece encodings, stage after stage.

Every stage takes (spark, docs, sf_dir), works on all rows that its predecessor
kept, and returns a frame that the caller writes and rereads as the next stage's
docs. All stages but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keydelta.llm import metric_join, mixing, piece_codec, secret_scan, toxicity
from keydelta.llm.common import spill, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches their language's threshold go. Labels come from the labels table."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    scored = toxicity.score(docs, model, tuple(docs.columns), out="__score")
    return scored.where(F.col("__score") < toxicity.threshold(model, F.col("lang"))).select(*docs.columns)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every class of near duplicates (five-word shingles, similarity 0.8 or more) the document of least id stays; of rows that share an id, one.

    Rows without doc_id belong to no class and stay.
    """
    heads = metric_join.join(docs, n=5, percent=80).where(F.col("doc_id") == F.col("component_id")).select("doc_id").distinct()
    first = Window.partitionBy("doc_id").orderBy("text")
    one = docs.join(heads, "doc_id", "left_semi").withColumn("__place", F.row_number().over(first)).where("__place = 1")
    return one.select(*docs.columns).unionByName(docs.where(F.col("doc_id").isNull()))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every span that a rule finds is replaced by its kind; n_chars follows the text."""
    masked = secret_scan.scan_frame(
        docs, keys=tuple(docs.columns), per_text=lambda text, spans: {"__masked": None if text is None else secret_scan.redact(text, spans)}, schema="__masked string"
    )
    changed = {"text": F.col("__masked")}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col("text") == F.col("__masked"), F.col("n_chars")).otherwise(F.length("__masked").cast(docs.schema["n_chars"].dataType))
    return masked.withColumns(changed).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources in their target shares: complete epochs as repeated rows, then part of a further one."""
    return mixing.mixed_documents(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, n_ids and the dropout encoding of every text; the copies that mixing made differ in their encodings."""
    from keydelta import _tokenizer_assets

    copies = Window.partitionBy("doc_id", F.xxhash64("text")).orderBy("lang", "source")
    numbered = docs.select("doc_id", "lang", "source", "text", F.row_number().over(copies).alias("__number"))
    ids = piece_codec.encode(numbered, _tokenizer_assets.path("piece_bpe_32k.model"), keep=("lang", "source"), cache=200_000, copy=F.col("__number"))
    return ids.withColumn("n_ids", (F.octet_length("piece_ids") / 2).cast("long"))


STAGES = [
    ("toxicity", drop_toxic),
    ("n-gram Jaccard join", keep_one_of_each),
    ("secret scan", mask_secrets),
    ("mixing", mix_sources),
    ("piece encoding", encode_pieces),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = spill(docs)
    return docs


#: The toxicity stage is a trained network, which SQL cannot express; tests hold every stage against brute force.
ORACLE_SQL = None
