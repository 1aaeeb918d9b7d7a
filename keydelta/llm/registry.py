"""The operators' registered queries: opN_<name> and pipeline, with SQL where SQL can express them."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

#: Modules that define NAME, query(spark, sf_dir) and ORACLE_SQL (None: tested against brute force).
MODULES = (
    "q01_piece_codec",
    "q02_site_quality",
    "q03_chat_tree",
    "q04_toxicity",
    "q05_quality_rules",
    "q06_metric_join",
    "q07_hash_search",
    "q08_mixing",
    "q09_secret_scan",
    "q10_token_store",
)


def _load() -> list:
    return [importlib.import_module(f"keydelta.llm.{m}") for m in MODULES]


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {m.NAME: m.query for m in _load()}


def oracle_sql() -> dict[str, str]:
    return {m.NAME: m.ORACLE_SQL for m in _load() if m.ORACLE_SQL}
