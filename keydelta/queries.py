"""Queries of the maintenance engine and their SQL oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from keydelta.workloads import running, social
from keydelta.workloads.runner import Case, oracle, result
from keydelta.workloads.shaped import SHAPED

FLAGSHIP = "kd_spj_price"


def _query(case: Case) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: result(spark, sf_dir, case)


CASES: dict[str, Case] = running.CASES | social.cases()
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {n: _query(c) for n, c in CASES.items()} | {n: q for n, (q, _) in SHAPED.items()}
ORACLES: dict[str, str] = {n: oracle(c) for n, c in CASES.items()} | {n: sql for n, (_, sql) in SHAPED.items() if sql}
