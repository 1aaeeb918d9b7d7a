"""op10: ids of all documents, written in the file format and read back. Tested against the library's own ids."""

from __future__ import annotations

import zlib

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm import token_store
from keydelta.llm.common import table

NAME = "op10_token_store"
ORACLE_SQL = None
VOCABULARY, END_ID = 49_408, 2


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keydelta import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    manifest, uri = token_store.store(table(spark, sf_dir, "documents"), path, VOCABULARY, END_ID)
    told = lambda doc, start, ids: (doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()))
    return token_store.read(manifest, uri, told, "doc_id long, start long, n_tokens long, ids_crc32 long")
