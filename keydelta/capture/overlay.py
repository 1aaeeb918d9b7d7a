"""Base tables after a batch: the stored rows overlaid with net changes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.model import POST


def roll_forward(old: DataFrame, net: DataFrame, key: Sequence[str]) -> DataFrame:
    """Rows whose key is not in the batch, and the batch's new rows: one join on the key, broadcast while the batch is small."""
    touched = net.select(*[F.col(c).alias(f"__k_{c}") for c in key])
    same = F.lit(True)
    for c in key:
        same = same & (F.col(c) == F.col(f"__k_{c}"))
    kept = old.join(touched, same, "left_anti")
    new = net.where(F.col("op") != "D").select(*[(F.col(c) if c in key else F.col(POST + c)).cast(old.schema[c].dataType).alias(c) for c in old.columns])
    return kept.unionByName(new)
