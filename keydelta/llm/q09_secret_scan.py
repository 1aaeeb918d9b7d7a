"""op9: the secret scan over all documents. SQL lacks automata; tests hold it against a regex reference."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession

from keydelta.llm.common import table
from keydelta.llm.secret_scan import BASE, scan_frame

NAME = "op9_secret_scan"
ORACLE_SQL = None


def digest(text: str | None, spans: list[tuple[str, int, int]]) -> dict:
    base = [s for s in spans if s[0] in BASE]
    told = lambda xs: ",".join(f"{k}:{a}:{b}" for k, a, b in xs)
    counts = {f"n_{k}": sum(s[0] == k for s in base) for k in BASE}
    return counts | {"base_sha256": hashlib.sha256(told(base).encode()).hexdigest(), "spans": told(spans)}


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_frame(
        table(spark, sf_dir, "documents"),
        per_text=digest,
        schema="n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, spans string",
    )
