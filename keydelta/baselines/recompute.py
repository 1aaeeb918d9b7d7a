"""Full recomputation: the oracle of every maintenance method, and the method to beat."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.plans.compile import Compiler
from keydelta.plans.nodes import Node, Scan


def recompute(plan: Node, tables: Mapping[str, DataFrame], done: Mapping[int, tuple[DataFrame, Node]] | None = None) -> DataFrame:
    """done: results of nodes below that are known already, by id of node."""

    def leaf(node: Node) -> DataFrame:
        assert isinstance(node, Scan)
        return tables[node.table].select(*[F.col(c).alias(n) for n, c in node.names.items()])

    compiler = Compiler(leaf)
    compiler.done.update(done or {})
    return compiler(plan)
