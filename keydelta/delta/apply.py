"""Applying deltas to stored rows: deletions, then updates, then insertions as upserts.

Matches compare ids null-safely; a match flag decides, never the new value,
which may be null. Deltas of one kind and one set of ids are united first, so a
set of deltas reads the stored rows once per distinct addressing.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.model import POST, DeltaSchema


def _match(ids: Sequence[str]):
    out = F.lit(True)
    for c in ids:
        out = out & F.col(c).eqNullSafe(F.col(f"__k_{c}"))
    return out


def _keyed(df: DataFrame, ids: Sequence[str], keep: Sequence[str] = ()) -> DataFrame:
    return df.select(*[F.col(c).alias(f"__k_{c}") for c in ids], *keep)


def apply_delete(view: DataFrame, schema: DeltaSchema, df: DataFrame) -> DataFrame:
    if not schema.ids:
        return view.join(df.select(F.lit(1).alias("__hit")).limit(1), F.lit(True), "left_anti")
    return view.join(_keyed(df, schema.ids).distinct(), _match(schema.ids), "left_anti")


def apply_update(view: DataFrame, schema: DeltaSchema, df: DataFrame) -> DataFrame:
    news = [F.col(POST + c).alias(f"__new_{c}") for c in schema.post]
    right = _keyed(df, schema.ids, [*news, F.lit(True).alias("__hit")])
    joined = view.join(right, _match(schema.ids), "left")
    hit = F.coalesce("__hit", F.lit(False))
    new = {c: F.when(hit, F.col(f"__new_{c}")).otherwise(F.col(c)).cast(view.schema[c].dataType).alias(c) for c in schema.post if c in view.columns}
    return joined.select(*[new.get(c, F.col(c)) for c in view.columns])


def apply_insert(view: DataFrame, ids: Sequence[str], schema: DeltaSchema, df: DataFrame) -> DataFrame:
    rows = df.select(*schema.ids, *[F.col(POST + c).alias(c) for c in schema.post])
    rows = rows.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in view.columns])
    if not ids:
        return view.join(rows.select(F.lit(1).alias("__hit")), F.lit(True), "left_anti").unionByName(rows)
    return view.join(_keyed(rows, ids), _match(ids), "left_anti").unionByName(rows)


def apply_all(view: DataFrame, ids: Sequence[str], deltas: Sequence[tuple[DeltaSchema, DataFrame]]) -> DataFrame:
    """The rows after all deltas; the full key is ``ids``."""
    merged: dict[tuple, tuple[DeltaSchema, DataFrame]] = {}
    for schema, df in deltas:
        slim = DeltaSchema(schema.relation, schema.kind, schema.ids, (), schema.post, schema.tight)
        at = (("del", "upd", "ins").index(schema.kind), schema.ids, schema.post)
        rows = df.select(*slim.columns())
        merged[at] = (slim, merged[at][1].unionByName(rows) if at in merged else rows)
    for (order, *_), (schema, df) in sorted(merged.items(), key=lambda x: x[0]):
        if order == 0:
            view = apply_delete(view, schema, df)
        elif order == 1:
            view = apply_update(view, schema, df.dropDuplicates(list(schema.ids)))
        else:
            view = apply_insert(view, ids, schema, df.dropDuplicates(list(ids)) if ids else df)
    return view
