"""Plans to DataFrames. Catalyst plans the rest: pushdown, pruning, join strategies, adaptive execution."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Collection

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.apply import apply_all
from keydelta.delta.model import DeltaSchema
from keydelta.functions.registered import GROUPED
from keydelta.plans.nodes import Agg, AntiJoin, Applied, Concat, DeltaRef, Distinct, Empty, GroupAgg, Join, Lateral, Node, Project, Scan, Select, SemiJoin, State, UnionAll, Window

_HINT = {"broadcast": "broadcast", "merge": "merge", "shuffle_hash": "shuffle_hash"}


def aggregate(a: Agg):
    match a.fn:
        case "count_all":
            return F.count(F.lit(1)).alias(a.name)
        case "count_distinct":
            return F.count_distinct(F.expr(a.arg)).alias(a.name)
        case _:
            return F.expr(f"{a.fn}({a.arg})").alias(a.name)


class Compiler:
    """resolve(leaf) gives the DataFrame of a Scan, DeltaRef or State; results of shared nodes are reused, and those of
    ``kept`` (ids of nodes) are written by ``keep`` first, so that they are computed once. narrow(leaf): whether it is a
    state that is computed, of which only the rows that a delta looks up are wanted."""

    narrow: Callable[[Node], bool] = staticmethod(lambda leaf: False)

    def __init__(self, resolve: Callable[[Node], DataFrame], kept: Collection[int] = (), keep: Callable[[DataFrame], DataFrame] = lambda df: df):
        self.resolve, self.done, self.kept, self.keep = resolve, {}, kept, keep

    def __call__(self, node: Node) -> DataFrame:
        if id(node) not in self.done:
            made = self._compile(node)
            self.done[id(node)] = (self.keep(made) if id(node) in self.kept else made, node)
        return self.done[id(node)][0]

    def _compile(self, node: Node) -> DataFrame:
        match node:
            case Scan() | DeltaRef() | State():
                return self.resolve(node)
            case Select():
                return self(node.child).where(node.condition)
            case Project():
                return self(node.child).select(*[F.expr(e).alias(n) for n, e in node.items.items()])
            case Join():
                left, right = self(node.left), self(node.right)
                if hasattr(node, "looks_up") and self.narrow(node.left):
                    left = left.join(right, F.expr(node.condition), "left_semi")  # Spark moves this, unlike a join, below the joins inside
                if node.hint:
                    right = right.hint(_HINT[node.hint])
                return left.crossJoin(right) if node.condition is None else left.join(right, F.expr(node.condition), "inner")
            case AntiJoin():
                return self(node.left).join(self(node.right), F.expr(node.condition), "left_anti")
            case SemiJoin():
                return self(node.left).join(self(node.right), F.expr(node.condition), "left_semi")
            case UnionAll():
                out = None
                for k, b in enumerate(node.branches):
                    part = self(b).withColumn(node.tag, F.lit(k))
                    out = part if out is None else out.unionByName(part, allowMissingColumns=True)
                return out.select(*node.columns())
            case GroupAgg():
                return self._grouped(node)
            case Window():
                over = f"OVER (PARTITION BY {', '.join(node.by)} ORDER BY {node.order} {node.frame})"
                return self(node.child).select("*", *[F.expr(f"{e} {over}").alias(n) for n, e in node.items.items()])
            case Lateral():
                child, name = self(node.child), f"lateral_{uuid.uuid4().hex}"
                child.createOrReplaceTempView(name)
                out = child.sparkSession.sql(f"SELECT t.*, f.* FROM {name} t, LATERAL {node.call} f")
                child.sparkSession.catalog.dropTempView(name)
                return out.select(*node.columns())
            case Distinct():
                return self(node.child).distinct()
            case Applied():
                rows, have, parts = self(node.child), set(node.child.columns()), []
                for d in node.deltas:
                    post = tuple(c for c in d.schema.post if c in have)
                    if post or d.schema.kind == "del" or d.schema.kind == "ins":
                        slim = DeltaSchema(d.schema.relation, d.schema.kind, d.schema.ids, (), post)
                        parts.append((slim, self(d.query).select(*slim.columns())))
                return apply_all(rows, node.ids, parts)
            case Concat():
                out = self(node.parts[0])
                for p in node.parts[1:]:
                    out = out.unionByName(self(p))
                return out
            case Empty():
                return self(node.like).where("false")
        raise TypeError(f"cannot compile {node}")

    def _grouped(self, node: GroupAgg) -> DataFrame:
        child, every = self(node.child), node.aggs + node.hidden
        own, user = [a for a in every if a.fn not in GROUPED], [a for a in every if a.fn in GROUPED]
        out = child.groupBy(*node.by).agg(*[aggregate(a) for a in own])
        if not user:
            return out
        keys = [F.col(c).alias(f"u__{c}") for c in node.by]  # user aggregates run apart and meet the others by group
        more = child.groupBy(*keys).agg(*[aggregate(a) for a in user])
        same = F.lit(True)
        for c in node.by:
            same = same & F.col(c).eqNullSafe(F.col(f"u__{c}"))
        return out.join(more, same).select(*node.columns())
