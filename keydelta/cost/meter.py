"""Metered costs: look-ups and accesses that a script or a row-delta plan makes on stored rows.

Logical counts, for there are no indexes here: where delta rows meet stored
rows, every delta row is a look-up and every match an access; where a delta is
applied, every delta row is a look-up and every touched row an access. Rows of
a cache or view that a delta is about to change are met once by a system that
updates in place; reads of such stores before the write are counted apart.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.baselines.row_delta import RowDelta
from keydelta.delta.apply import _keyed, _match
from keydelta.plans.nodes import DeltaRef, GroupAgg, Join, Node, Scan, Select, SemiJoin, State
from keydelta.plans.script import Executor, Script


@dataclass
class Cost:
    lookups: int = 0
    accesses: int = 0

    @property
    def total(self) -> int:
        return self.lookups + self.accesses


def _holds_delta(n: Node) -> bool:
    return any(isinstance(x, DeltaRef) for x in n.walk())


def key_cost(script: Script, ex: Executor) -> tuple[Cost, Cost, Cost]:
    """(computing from base tables, reading stores before they are written, applying) of a script whose executor has run."""
    compute, reads, apply = Cost(), Cost(), Cost()
    seen: set[int] = set()
    for step in script.steps:
        if step.query is None:
            continue
        for n in step.query.walk():
            if id(n) in seen or not isinstance(n, (Join, SemiJoin)):
                continue
            seen.add(id(n))
            a, b = n.children
            stored, probing = (a, b) if isinstance(a, State) and _holds_delta(b) else (b, a) if isinstance(b, State) and _holds_delta(a) else (None, None)
            if stored is None:
                continue
            cost = reads if id(stored.node) in script.stored else compute
            left, right = ex.compiler(a), ex.compiler(b)
            cost.lookups += ex.compiler(probing).count()
            cost.accesses += left.join(right, F.expr(n.condition or "true")).count()
    nodes = {script.stored[id(n)]: n for n in script.plan.walk() if id(n) in script.stored}
    for name, node in nodes.items():
        for d in script.deltas[id(node)]:
            rows = ex.resolve(d.query)
            apply.lookups += rows.count()
            view = ex.state(node, "pre")
            apply.accesses += rows.count() if d.schema.kind == "ins" else view.join(_keyed(rows, d.schema.ids), _match(d.schema.ids), "left_semi").count()
    return compute, reads, apply


def row_cost(rd: RowDelta, keep: Callable[[DataFrame], DataFrame] = lambda df: df) -> tuple[Cost, Cost]:
    """(computing, applying) of the row-delta method for changes of one table that joins and selections lead to the view.

    Joins are met in the plan's order with the delta first, one index look-up per row and join. keep: writes what a join
    met (spill), so that counting the next join does not meet it again.
    """
    compute, apply = Cost(), Cost()

    def changed(node: Node) -> bool:
        return any(isinstance(n, Scan) and n.table in rd.nets for n in node.walk())

    def visit(node: Node) -> DataFrame:
        match node:
            case Scan():
                return rd.change(node)[1]
            case Select():
                return visit(node.child).where(node.condition)
            case Join():
                own, other = (node.left, node.right) if changed(node.left) else (node.right, node.left)
                rows = visit(own)
                met = keep(rows.join(rd.before(other), F.expr(node.condition)))
                compute.lookups += rows.count()
                compute.accesses += met.count()
                return met
            case GroupAgg():
                return visit(node.child)
        raise TypeError(f"not metered: {type(node).__name__}")

    rows = visit(rd.plan)
    touched = rows.select(*rd.plan.ids).distinct().count()
    apply.lookups, apply.accesses = touched, touched
    return compute, apply


