"""The algebra: nodes of view plans and of the queries that maintenance scripts consist of.

Columns of one plan have distinct names (a scan renames as it reads), so joins
need no qualifiers. ``ids`` is filled by ``plans.keys`` for view plans.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from keydelta.functions.exprs import require_deterministic


@dataclass(eq=False)
class Node:
    @property
    def children(self) -> list[Node]:
        return []

    def columns(self) -> list[str]:
        raise NotImplementedError

    def walk(self):
        yield self
        for c in self.children:
            yield from c.walk()


@dataclass(eq=False)
class Scan(Node):
    """A base table; ``names`` maps output columns to the table's. ``key`` lists output columns."""

    table: str
    names: dict[str, str]
    key: list[str]

    def columns(self):
        return list(self.names)


@dataclass(eq=False)
class Select(Node):
    child: Node
    condition: str

    def __post_init__(self):
        require_deterministic(self.condition)

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return self.child.columns()


@dataclass(eq=False)
class Project(Node):
    """items: output column -> expression."""

    child: Node
    items: dict[str, str]

    def __post_init__(self):
        for e in self.items.values():
            require_deterministic(e)

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return list(self.items)


@dataclass(eq=False)
class Join(Node):
    """Inner join; condition None: cross product. hint: broadcast, merge, shuffle_hash for the right side."""

    left: Node
    right: Node
    condition: str | None = None
    hint: str | None = None

    @property
    def children(self):
        return [self.left, self.right]

    def columns(self):
        return self.left.columns() + self.right.columns()


@dataclass(eq=False)
class SemiJoin(Node):
    left: Node
    right: Node
    condition: str

    @property
    def children(self):
        return [self.left, self.right]

    def columns(self):
        return self.left.columns()


@dataclass(eq=False)
class AntiJoin(SemiJoin):
    pass


@dataclass(eq=False)
class UnionAll(Node):
    """Bag union; rows of a branch carry its number in ``tag``. Missing id columns of a branch are null."""

    branches: list[Node]
    tag: str = "__branch"

    @property
    def children(self):
        return self.branches

    def columns(self):
        out = [self.tag]
        for b in self.branches:
            out += [c for c in b.columns() if c not in out]
        return out


@dataclass(frozen=True)
class Agg:
    """fn: sum, count (of non-null), count_all, or any other aggregate of Spark SQL by name."""

    name: str
    fn: str
    arg: str | None = None


@dataclass(eq=False)
class GroupAgg(Node):
    """Grouping; ``hidden`` counts (rows, non-null arguments of sums) make deletions exact."""

    child: Node
    by: list[str]
    aggs: list[Agg]
    hidden: list[Agg] = field(default_factory=list)

    def __post_init__(self):
        if not self.hidden:
            own = self.aggs[0].name if self.aggs else "_".join(self.by)  # columns of one plan have distinct names
            self.hidden = [Agg(f"__rows_{own}", "count_all")] + [Agg(f"__n_{a.name}", "count", a.arg) for a in self.aggs if a.fn == "sum"]

    @property
    def rows(self) -> str:
        """The hidden column that counts a group's rows."""
        return self.hidden[0].name

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return self.by + [a.name for a in self.aggs + self.hidden]


@dataclass(eq=False)
class Window(Node):
    """One window column per item (expression without OVER); partitions are recomputed as wholes."""

    child: Node
    by: list[str]
    order: str
    items: dict[str, str]
    frame: str = ""

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return self.child.columns() + list(self.items)


@dataclass(eq=False)
class Lateral(Node):
    """Rows of a deterministic table function of each input row: ``call`` is SQL over the input's columns, ``ordinal`` the
    function's column that tells the rows of one input row apart, ``added`` its other columns."""

    child: Node
    call: str
    ordinal: str
    added: list[str]

    def __post_init__(self):
        require_deterministic(self.call)

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return [*self.child.columns(), self.ordinal, *self.added]


# --- leaves of script queries -------------------------------------------------------------------------------


@dataclass(eq=False)
class DeltaRef(Node):
    """Rows of a delta, as columns ids, pre__x, post__x."""

    name: str
    cols: list[str]

    def columns(self):
        return self.cols


@dataclass(eq=False)
class State(Node):
    """A subplan's rows before ('pre') or after ('post') the batch."""

    node: Node
    when: str

    def columns(self):
        return self.node.columns()


@dataclass(eq=False)
class Distinct(Node):
    """Distinct rows of a script query."""

    child: Node

    @property
    def children(self):
        return [self.child]

    def columns(self):
        return self.child.columns()


@dataclass(eq=False)
class Applied(Node):
    """Rows after deltas of their relation: of rows that any delta names, as they were, those that are left, as they are, and the new ones."""

    child: Node
    ids: list[str]
    deltas: list  # of Derived

    @property
    def children(self):
        return [self.child, *[d.query for d in self.deltas]]

    def columns(self):
        return self.child.columns()


@dataclass(eq=False)
class Concat(Node):
    """Rows of queries of equal columns, one after another."""

    parts: list[Node]

    @property
    def children(self):
        return self.parts

    def columns(self):
        return self.parts[0].columns()


@dataclass(eq=False)
class Empty(Node):
    """No rows, in the columns of ``like``."""

    like: Node

    def columns(self):
        return self.like.columns()


# --- derived operators --------------------------------------------------------------------------------------


def distinct(child: Node) -> GroupAgg:
    """Duplicate elimination as grouping on all columns."""
    return GroupAgg(child, child.columns(), [])


def _same(left: Node, right: Node, names: dict[str, str]) -> str:
    return " AND ".join(f"{a} <=> {b}" for a, b in names.items())


def except_(left: Node, right: Node, names: dict[str, str]) -> Node:
    """Distinct rows of left that right lacks; names pairs left columns with right ones."""
    return AntiJoin(distinct(Project(left, {a: a for a in names})), right, _same(left, right, names))


def intersect(left: Node, right: Node, names: dict[str, str]) -> Node:
    return SemiJoin(distinct(Project(left, {a: a for a in names})), right, _same(left, right, names))


def left_outer(left: Node, right: Node, condition: str, nulls: dict[str, str]) -> UnionAll:
    """Matches, and unmatched left rows padded with typed nulls (right column -> SQL type)."""
    lone = AntiJoin(left, right, condition)
    padded = Project(lone, {c: c for c in left.columns()} | {c: f"CAST(NULL AS {t})" for c, t in nulls.items()})
    return UnionAll([Join(left, right, condition), padded])


def right_outer(left: Node, right: Node, condition: str, nulls: dict[str, str]) -> UnionAll:
    """Matches, and unmatched right rows padded with typed nulls (left column -> SQL type)."""
    return left_outer(right, left, condition, nulls)


def full_outer(left: Node, right: Node, condition: str, left_nulls: dict[str, str], right_nulls: dict[str, str]) -> UnionAll:
    """Matches, unmatched left rows (right columns null) and unmatched right rows (left columns null)."""
    pad = lambda kept, other, nulls: Project(AntiJoin(kept, other, condition), {c: c for c in kept.columns()} | {c: f"CAST(NULL AS {t})" for c, t in nulls.items()})
    return UnionAll([Join(left, right, condition), pad(left, right, right_nulls), pad(right, left, left_nulls)])


def average(child: Node, by: list[str], name: str, arg: str, more: list[Agg] | None = None, sum_type: str = "DOUBLE") -> Project:
    """AVG through its operator caches: a sum and a count, each kept by its own rule."""
    more = more or []
    g = GroupAgg(child, by, [Agg(f"__sum_{name}", "sum", arg), Agg(f"__cnt_{name}", "count", arg), *more])
    value = f"CASE WHEN __cnt_{name} = 0 THEN NULL ELSE CAST(__sum_{name} AS {sum_type}) / __cnt_{name} END"
    return Project(g, {c: c for c in g.columns()} | {name: value})
