"""Properties of deltas: effectiveness, dummy rows, compactness."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.apply import _keyed, _match
from keydelta.delta.model import POST, DeltaSchema


def violations(schema: DeltaSchema, df: DataFrame, post: DataFrame) -> DataFrame:
    """Delta rows that do not show final values: insertions absent from the post-state or different there, deletions
    that still match, updates of which a matching row holds other values."""
    ids = schema.ids
    right = post.select(*[F.col(c).alias(f"__k_{c}") for c in ids], *[F.col(c).alias(f"__now_{c}") for c in schema.post])
    same = F.lit(True)
    for c in schema.post:
        same = same & F.col(POST + c).eqNullSafe(F.col(f"__now_{c}"))
    if schema.kind == "ins":
        return df.join(right, _match(ids) & same, "left_anti")
    if schema.kind == "del":
        return df.join(right, _match(ids), "left_semi")
    return df.join(right, _match(ids) & ~same, "left_semi")


def dummy_rows(schema: DeltaSchema, df: DataFrame, view: DataFrame) -> DataFrame:
    """Update and delete rows that name nothing in the view: the price of overestimation."""
    return df.join(_keyed(view, schema.ids), _match(schema.ids), "left_anti")


def compression(row_delta: DataFrame, key_delta: DataFrame) -> float:
    """p: row-delta rows per key-delta row (above 1: compact, below 1: overestimating)."""
    return row_delta.count() / max(1, key_delta.count())
