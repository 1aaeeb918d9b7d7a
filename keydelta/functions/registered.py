"""Deterministic user functions of the operator views: scalar, vectorised, aggregate and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


#: Aggregates that Spark computes apart from its own.
GROUPED = {"kd_span"}


def register(spark: SparkSession) -> None:
    """Make kd_reversed, kd_scaled, kd_span and kd_words known to SQL expressions of this session."""

    def reversed_text(s):
        return None if s is None else s[::-1]

    def scaled(a: pd.Series, b: pd.Series) -> pd.Series:
        return a * b

    def span(x: pd.Series) -> float:
        known = x.dropna()
        return float(known.max() - known.min()) if len(known) else None

    class Words:
        """(place from 1, word) of a text; a null text has none."""

        def eval(self, text: str):
            if text is not None:
                for place, word in enumerate(text.split(" "), 1):
                    yield place, word

    spark.udf.register("kd_reversed", F.udf(reversed_text, "string"))
    spark.udf.register("kd_scaled", F.pandas_udf(scaled, "double"))
    spark.udf.register("kd_span", F.pandas_udf(span, "double"))
    spark.udtf.register("kd_words", F.udtf(Words, returnType="place: int, word: string"))
