"""Which deltas of a base table a view wants, and their instances from net changes.

Per scan: insertions, deletions with all old values, one update for each
conditional set (attributes that one operator's condition tests) and one for the
rest, all with full old values. A change goes into every update of which it
touches an attribute. Without this grouping there would be a schema for each
subset of attributes; with one for all attributes (``coarse``) every update
would count as touching every condition.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.model import POST, PRE, DeltaSchema
from keydelta.functions.exprs import columns_of
from keydelta.plans.nodes import GroupAgg, Join, Node, Project, Scan, Select, SemiJoin


def conditional_sets(plan: Node) -> list[frozenset[str]]:
    """Columns that each operator tests, traced down to scan columns through projections."""

    def below(node: Node, cols: frozenset[str]) -> frozenset[str]:
        if isinstance(node, Project):
            return frozenset().union(*[columns_of(node.items.get(c, c), node.child.columns()) for c in cols]) if cols else cols
        return cols

    out: list[frozenset[str]] = []

    def visit(node: Node, pending: list[frozenset[str]]) -> None:
        own = []
        if isinstance(node, Select):
            own = [columns_of(node.condition, node.columns())]
        elif isinstance(node, Join) and node.condition or isinstance(node, SemiJoin):
            own = [columns_of(node.condition, node.left.columns() + node.right.columns())]
        elif isinstance(node, GroupAgg):
            own = [frozenset(node.by)]
        now = [below(node, s) for s in [*pending, *own]]
        if isinstance(node, Scan):
            out.extend(s & set(node.columns()) for s in now)
        for c in node.children:
            visit(c, [s & set(c.columns()) for s in now])

    visit(plan, [])
    return list(dict.fromkeys(s for s in out if s))


def base_schemas(plan: Node, scan: Scan, mode: str = "grouped") -> list[DeltaSchema]:
    """Schemas of the deltas of one scan, in the scan's output names."""
    key, attrs = tuple(scan.key), tuple(c for c in scan.columns() if c not in scan.key)
    out = [DeltaSchema(scan.table, "ins", key, (), attrs, True), DeltaSchema(scan.table, "del", key, attrs, (), True)]
    if mode == "coarse":
        groups = [attrs] if attrs else []
    else:
        groups, seen = [], set()
        for s in conditional_sets(plan):
            if (own := tuple(c for c in attrs if c in s)) and own not in groups:
                groups.append(own)
                seen.update(own)
        if rest := tuple(c for c in attrs if c not in seen):
            groups.append(rest)
    return [*out, *[DeltaSchema(scan.table, "upd", key, attrs, g, True) for g in groups]]


def instances(net: DataFrame, scan: Scan, schema: DeltaSchema) -> DataFrame:
    """Rows of the net changes (key, op, pre__x, post__x in the table's names) that belong to a schema."""
    names = scan.names
    col = lambda when, c: F.col(when + names[c])
    ids = [F.col(names[c]).alias(c) for c in schema.ids]
    cols = [*ids, *[col(PRE, c).alias(PRE + c) for c in schema.pre], *[col(POST, c).alias(POST + c) for c in schema.post]]
    if schema.kind != "upd":
        return net.where(F.col("op") == {"ins": "I", "del": "D"}[schema.kind]).select(*cols)
    changed = F.lit(False)
    for c in schema.post:
        changed = changed | ~col(PRE, c).eqNullSafe(col(POST, c))
    return net.where((F.col("op") == "U") & changed).select(*cols)
