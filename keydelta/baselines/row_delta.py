"""Row-at-a-time maintenance, the main comparator: one delta row per touched view row.

Every node's change is a pair of full-row frames: rows as they were (minus) and
as they are (plus). Joins meet both with the other side's stored rows, which is
the cost that key-addressed deltas avoid. No caches; grouping adds signed sums to
the touched groups of the stored view, or, below the top, of the grouping's input
restricted to those groups. Nothing is recomputed as a whole.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.baselines.recompute import recompute
from keydelta.capture.overlay import roll_forward
from keydelta.delta.model import POST, PRE
from keydelta.operators.aggregate import LINEAR
from keydelta.plans.compile import Compiler, aggregate
from keydelta.plans.nodes import AntiJoin, GroupAgg, Join, Lateral, Node, Project, Scan, Select, SemiJoin, UnionAll, Window


class RowDelta:
    """One batch. view: the stored view before it, from which touched groups are read; without it they are computed."""

    def __init__(self, plan: Node, bases: Mapping[str, DataFrame], nets: Mapping[str, DataFrame], keys: Mapping[str, list[str]], view: DataFrame | None = None):
        self.plan, self.bases, self.nets, self.view = plan, bases, nets, view
        self.posts = dict(bases) | {t: roll_forward(bases[t], n, keys[t]) for t, n in nets.items()}

    def before(self, node: Node) -> DataFrame:
        return recompute(node, self.bases)

    def after(self, node: Node) -> DataFrame:
        return recompute(node, self.posts)

    def change(self, node: Node) -> tuple[DataFrame, DataFrame]:
        """(minus, plus): touched rows before and after, distinct on the key."""
        match node:
            case Scan():
                net = self.nets.get(node.table)
                if net is None:
                    none = self.before(node).where("false")
                    return none, none
                pick = lambda prefix: [
                    (F.col(c) if n in node.key else F.col(prefix + c)).alias(n) for n, c in node.names.items()
                ]
                return net.where("op <> 'I'").select(*pick(PRE)), net.where("op <> 'D'").select(*pick(POST))
            case Select():
                m, p = self.change(node.child)
                return m.where(node.condition), p.where(node.condition)
            case Project():
                cols = [F.expr(e).alias(n) for n, e in node.items.items()]
                m, p = self.change(node.child)
                return m.select(*cols), p.select(*cols)
            case Lateral():
                m, p = self.change(node.child)
                return self._on(node, m), self._on(node, p)
            case Join():
                (ml, pl), (mr, pr) = self.change(node.left), self.change(node.right)
                meet = lambda a, b: a.crossJoin(b) if node.condition is None else a.join(b, F.expr(node.condition))
                minus = meet(ml, self.before(node.right)).unionByName(meet(self.before(node.left), mr))
                plus = meet(pl, self.after(node.right)).unionByName(meet(self.after(node.left), pr))
                return minus.dropDuplicates(node.ids), plus.dropDuplicates(node.ids)
            case SemiJoin():
                return self._filtering(node, anti=isinstance(node, AntiJoin))
            case UnionAll():
                both = [self.change(b) for b in node.branches]
                tagged = lambda k: self._tagged(node, [x[k] for x in both])
                return tagged(0), tagged(1)
            case GroupAgg():
                return self._group(node)
            case Window():
                m, p = self.change(node.child)
                groups = m.select(*node.by).unionByName(p.select(*node.by)).distinct()
                return self._touched(node, groups, "before"), self._touched(node, groups, "after")
        raise TypeError(f"no row-delta rule for {type(node).__name__}")

    @staticmethod
    def _tagged(node: UnionAll, parts: list[DataFrame]) -> DataFrame:
        out = None
        for k, df in enumerate(parts):
            df = df.withColumn(node.tag, F.lit(k))
            out = df if out is None else out.unionByName(df, allowMissingColumns=True)
        return out.select(*node.columns())

    @staticmethod
    def _of(rows: DataFrame, groups: DataFrame, by: list[str]) -> DataFrame:
        keyed = groups.select(*[F.col(c).alias(f"g__{c}") for c in by])
        same = F.lit(True)
        for c in by:
            same = same & F.col(c).eqNullSafe(F.col(f"g__{c}"))
        return rows.join(keyed, same, "left_semi")

    def _filtering(self, node: SemiJoin, anti: bool) -> tuple[DataFrame, DataFrame]:
        theta, how = F.expr(node.condition), "left_anti" if anti else "left_semi"
        (ml, pl), (mr, pr) = self.change(node.left), self.change(node.right)
        y0, y1 = self.before(node.right), self.after(node.right)
        touched = mr.unionByName(pr)
        minus = ml.join(y0, theta, how).unionByName(self.before(node.left).join(touched, theta, "left_semi").join(y0, theta, how))
        plus = pl.join(y1, theta, how).unionByName(self.after(node.left).join(touched, theta, "left_semi").join(y1, theta, how))
        return minus.dropDuplicates(node.ids), plus.dropDuplicates(node.ids)

    def _touched(self, node: GroupAgg | Window, groups: DataFrame, when: str) -> DataFrame:
        """Rows of the groups (or partitions) named, from the stored view or from the input's rows in those groups."""
        if when == "before" and node is self.plan and self.view is not None:
            return self._of(self.view, groups, node.by)
        return self._on(node, self._of((self.before if when == "before" else self.after)(node.child), groups, node.by))

    @staticmethod
    def _on(node: Node, rows: DataFrame) -> DataFrame:
        """The node over given rows in the place of its child."""
        over = Compiler(lambda leaf: rows)
        over.done[id(node.child)] = (rows, node.child)
        return over(node)

    def _group(self, node: GroupAgg) -> tuple[DataFrame, DataFrame]:
        m, p = self.change(node.child)
        every = node.aggs + node.hidden
        linear = all(a.fn in LINEAR for a in every)
        if node.by:
            groups = m.select(*node.by).unionByName(p.select(*node.by)).distinct()
            old = self._touched(node, groups, "before")
            if not linear:
                return old, self._touched(node, groups, "after")
        else:
            old = self.view if node is self.plan and self.view is not None else self.before(node)
            if not linear:
                return old, self.after(node)
        add = lambda df, sign: df.groupBy(*node.by).agg(*[aggregate(a) for a in every]).select(
            *node.by, *[(F.col(a.name) * sign).alias(a.name) for a in every]
        )
        parts = add(m, -1).unionByName(add(p, 1)).unionByName(old.select(*node.by, *[a.name for a in every]))
        new = parts.groupBy(*node.by).agg(*[F.sum(a.name).alias(a.name) for a in every])
        if node.by:
            new = new.where(F.col(node.rows) > 0)
        for a in node.aggs:
            if a.fn == "sum":
                new = new.withColumn(a.name, F.when(F.col(f"__n_{a.name}") > 0, F.col(a.name)))
        return old, new.select(*old.columns)

    def maintained(self, view: DataFrame, change: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
        """The stored view after deleting and inserting single rows by the full key. change: the view's, if known already."""
        ids = self.plan.ids
        minus, plus = change or self.change(self.plan)
        if not ids:
            return plus
        touched = minus.select(*ids).unionByName(plus.select(*ids)).distinct().select(*[F.col(c).alias(f"k__{c}") for c in ids])
        same = F.lit(True)
        for c in ids:
            same = same & F.col(c).eqNullSafe(F.col(f"k__{c}"))
        rows = plus.select(*[F.col(c).cast(view.schema[c].dataType).alias(c) for c in view.columns])
        return view.join(touched, same, "left_anti").unionByName(rows)
