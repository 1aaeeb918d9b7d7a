"""op1: dropout encodings of all documents and their decoded texts. Tested against the library and for round trips."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.llm import piece_codec
from keydelta.llm.common import table

NAME = "op1_piece_codec"
ORACLE_SQL = None


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: number and crc32 of its ids, and digests of the text given and the text decoded from them."""
    from keydelta import _tokenizer_assets

    model = _tokenizer_assets.path("piece_bpe_32k.model")
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.sha2("text", 256).alias("text_sha256"))
    ids = piece_codec.encode(docs, model, keep=("text_sha256",))
    ids = ids.select("doc_id", "text_sha256", "piece_ids", (F.octet_length("piece_ids") / 2).cast("long").alias("n_ids"), F.crc32("piece_ids").alias("ids_crc32"))
    return piece_codec.decode(ids, model).select(
        "doc_id", "n_ids", "ids_crc32", "text_sha256", F.sha2("text", 256).alias("decoded_sha256"), F.length("text").cast("long").alias("decoded_chars")
    )
