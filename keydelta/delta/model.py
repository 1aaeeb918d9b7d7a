"""Key-addressed deltas: one row names part of a view's key and so may stand for many view rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PRE, POST = "pre__", "post__"


@dataclass(frozen=True)
class DeltaSchema:
    """kind: ins, del or upd. ids: key columns a row names. pre, post: attributes with old and new values.

    tight: every named row exists in the post-state (base deltas after net compaction), so no row is a dummy.
    """

    relation: str
    kind: str
    ids: tuple[str, ...]
    pre: tuple[str, ...] = ()
    post: tuple[str, ...] = ()
    tight: bool = False

    def __post_init__(self):
        if self.kind not in ("ins", "del", "upd"):
            raise ValueError(f"unknown kind {self.kind}")
        if self.kind == "ins" and self.pre or self.kind == "del" and self.post or self.kind == "upd" and not self.post:
            raise ValueError(f"a {self.kind} delta with pre {self.pre} and post {self.post}")

    def columns(self) -> list[str]:
        return [*self.ids, *[PRE + c for c in self.pre], *[POST + c for c in self.post]]


def check_schema(schema: DeltaSchema, df: DataFrame) -> DataFrame:
    """Rows that break the rule that the named ids are a key of the delta (empty if well-formed)."""
    return df.groupBy(*schema.ids).agg(F.count("*").alias("rows")).where("rows > 1")


def drop_pre(schema: DeltaSchema, df: DataFrame) -> tuple[DeltaSchema, DataFrame]:
    """Without pre-values: the same meaning, less pruning."""
    bare = DeltaSchema(schema.relation, schema.kind, schema.ids, (), schema.post, schema.tight)
    return bare, df.select(*bare.columns())
