"""Propagation rules of grouping and windows.

Sums and counts (and so averages, which are made of both) are kept blocking: the
deltas of the input together name the touched input rows; per group the change
is what those rows add after the batch minus what they added before. Where a
single update misses the grouping attributes, both sums come from the rows as
they were, joined with the delta, and the state afterwards is not read at all.
Hidden counts tell an empty group from a sum of zero, and a sum of nulls from
one of values. Any other aggregate recomputes the groups that were touched.
"""

from __future__ import annotations

from keydelta.delta.model import POST
from keydelta.functions.exprs import columns_of, over
from keydelta.operators.base import Derived, as_delete, as_insert, as_update, blocking, hit, match
from keydelta.plans.keys import attrs_of
from keydelta.plans.nodes import Agg, AntiJoin, Applied, Concat, Distinct, GroupAgg, Join, Node, Project, Select, SemiJoin, State, Window

LINEAR = {"sum", "count", "count_all"}


def _relevant(node: GroupAgg, deltas: list[Derived]) -> list[Derived]:
    used = set(node.by)
    for a in node.aggs + node.hidden:
        if a.arg:
            used |= columns_of(a.arg, node.child.columns())
    return [d for d in deltas if d.schema.kind != "upd" or used & set(d.schema.post)]


def _touched(child: Node, deltas: list[Derived], wanted: list[str]) -> tuple[Node, Node]:
    """Input rows that any delta names, each once, as they were and as they are, in the ids and the wanted columns.

    The latter follow from the former and the deltas, so the input after the batch is not read."""
    # an insertion is an upsert and may name a row that was there
    need = list(dict.fromkeys([*child.ids, *wanted]))
    parts = [Project(hit(State(child, "pre"), d), {c: c for c in need}) for d in deltas]
    before = parts[0] if len(parts) == 1 else Distinct(Concat(parts))
    return before, Applied(before, list(child.ids), list(deltas))


def _used(node: GroupAgg) -> list[str]:
    return [*node.by, *[c for a in node.aggs + node.hidden if a.arg for c in columns_of(a.arg, node.child.columns())]]


def _value(a: Agg, arg: str | None) -> str:
    """What one input row adds."""
    if a.fn == "count_all":
        return "1L"
    if a.fn == "count":
        return f"CASE WHEN {arg} IS NULL THEN 0L ELSE 1L END"
    return arg or ""


@blocking(GroupAgg)
def group(node: GroupAgg, deltas: list[Derived], options) -> list[Derived]:
    deltas = _relevant(node, deltas)
    if not deltas:
        return []
    general = getattr(options, "agg_rules", "auto") == "general"
    if not general and all(a.fn in LINEAR for a in node.aggs):
        return _linear(node, deltas)
    return _general(node, deltas)


def _linear(node: GroupAgg, deltas: list[Derived]) -> list[Derived]:
    every = node.aggs + node.hidden
    d = deltas[0]
    if len(deltas) == 1 and d.schema.kind == "upd" and not set(node.by) & set(d.schema.post):
        # new values ride with the delta; old ones are the rows as they were
        ids = d.schema.ids
        news = {c: f"n__{c}" for c in d.schema.post}
        changes = Project(d.query, {"k__" + c: c for c in ids} | {n: POST + c for c, n in news.items()})
        before = State(node.child, "pre")
        met = Join(before, changes, match(ids))
        met.looks_up = (before, d)
        gained = {f"v__{a.name}": f"coalesce({_value(a, over(a.arg, news) if a.arg else None)}, 0) - coalesce({_value(a, a.arg)}, 0)" for a in every}
        rows = Project(met, {c: c for c in node.by} | gained)  # one pass over what is met; a null adds nothing, before as after
    else:
        before, after = _touched(node.child, deltas, _used(node))
        rows = Concat([
            Project(before, {c: c for c in node.by} | {f"v__{a.name}": f"-({_value(a, a.arg)})" for a in every}),
            Project(after, {c: c for c in node.by} | {f"v__{a.name}": _value(a, a.arg) for a in every}),
        ])
    change = GroupAgg(rows, node.by, [Agg(f"d__{a.name}", "sum", f"v__{a.name}") for a in every], [Agg("__any", "count_all")])
    moved = Project(change, {"g__" + c: c for c in node.by} | {f"d__{a.name}": f"d__{a.name}" for a in every})
    old = State(node, "pre")
    on_group = " AND ".join(f"{c} <=> g__{c}" for c in node.by) or "true"

    def total(a: Agg, old_value: str) -> str:
        plus = f"coalesce({old_value}, 0) + coalesce(d__{a.name}, 0)"
        if a.fn != "sum":
            return plus
        left = f"coalesce(__n_{a.name}, 0) + coalesce(d____n_{a.name}, 0)" if old_value != "NULL" else f"coalesce(d____n_{a.name}, 0)"
        return f"CASE WHEN {left} = 0 THEN NULL ELSE {plus} END"

    if not node.by:  # one row, always there, whatever it counts
        met = Project(Join(old, moved, None), {f"t__{a.name}": total(a, a.name) for a in every})
        return [as_update(node, Project(met, {a.name: f"t__{a.name}" for a in every}), tuple(a.name for a in every))]
    met = Project(Join(old, moved, on_group), {c: c for c in node.by} | {f"t__{a.name}": total(a, a.name) for a in every})
    as_is = {c: c for c in node.by} | {a.name: f"t__{a.name}" for a in every}
    rows_left = node.rows
    kept, gone = Select(met, f"t__{rows_left} > 0"), Select(met, f"t__{rows_left} <= 0")
    fresh = AntiJoin(moved, Project(old, {c: c for c in node.by}), on_group)
    fresh = Project(Select(fresh, f"d__{rows_left} > 0"), {c: "g__" + c for c in node.by} | {a.name: total(a, "NULL") for a in every})
    moves = any(x.schema.kind != "upd" or set(node.by) & set(x.schema.post) for x in deltas)
    out = [as_update(node, Project(kept, as_is), tuple(a.name for a in every))]
    return [*out, as_delete(node, gone), as_insert(node, fresh)] if moves else out


def _general(node: GroupAgg, deltas: list[Derived]) -> list[Derived]:
    """Recompute touched groups from the input as it is now."""
    if not node.by:
        now = GroupAgg(State(node.child, "post"), [], node.aggs, node.hidden)
        return [as_update(node, now, tuple(attrs_of(node)))]  # one row, always there
    names = {"g__" + c: c for c in node.by}
    groups = Distinct(Concat([Project(rows, names) for rows in _touched(node.child, deltas, node.by)]))
    on_group = " AND ".join(f"{c} <=> g__{c}" for c in node.by)
    now = GroupAgg(SemiJoin(State(node.child, "post"), groups, on_group), node.by, node.aggs, node.hidden)
    was = Project(State(node, "pre"), names)
    here = Project(now, names)
    return [
        as_update(node, SemiJoin(now, was, on_group), tuple(attrs_of(node))),
        as_insert(node, AntiJoin(now, was, on_group)),
        as_delete(node, AntiJoin(SemiJoin(State(node, "pre"), groups, on_group), here, on_group)),
    ]


@blocking(Window)
def window(node: Window, deltas: list[Derived], options) -> list[Derived]:
    """Partitions that were touched, before or after, are recomputed as wholes: rows that were there are updated (their
    window columns may have changed though they did not), new ones inserted, and what was deleted stays deleted."""
    if not deltas:
        return []
    names = {"g__" + c: c for c in node.by}
    groups = Distinct(Concat([Project(rows, names) for rows in _touched(node.child, deltas, node.by)]))
    on_group = " AND ".join(f"{c} <=> g__{c}" for c in node.by)
    now = Window(SemiJoin(State(node.child, "post"), groups, on_group), node.by, node.order, node.items, node.frame)
    was = Project(State(node.child, "pre"), {"k__" + c: c for c in node.ids})
    same = match(node.ids)
    return [
        as_update(node, SemiJoin(now, was, same), tuple(attrs_of(node))),
        as_insert(node, AntiJoin(now, was, same), fresh=True),
        *[d for d in deltas if d.schema.kind == "del"],
    ]
