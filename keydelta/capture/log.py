"""Modification log, net compaction and snapshot comparison.

A log row is (seq, op, key columns, pre struct, post struct): op I, U or D, pre
null for I, post null for D. Net changes are one row per key: the key columns,
op, and pre__x / post__x for every attribute.
"""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from keydelta.delta.model import POST, PRE
from keydelta.sources.store import Folder


def net_changes(log: DataFrame, key: Sequence[str], attrs: Sequence[str]) -> DataFrame:
    """Many modifications of a row become one or none: partial aggregates by key, then one shuffle of the batch.

    I..D: none. I..U: I. U..D: D. D..I and U..U: U, or none if nothing changed in the end.
    """
    first = F.min_by(F.struct("op", "pre"), "seq")
    last = F.max_by(F.struct("op", "post"), "seq")
    rows = log.groupBy(*key).agg(first.alias("a"), last.alias("b"))
    was, is_ = F.col("a.op") != "I", F.col("b.op") != "D"
    op = F.when(was & is_, "U").when(is_, "I").when(was, "D")
    rows = rows.select(
        *key, op.alias("op"),
        *[F.when(was, F.col(f"a.pre.{c}")).alias(PRE + c) for c in attrs], *[F.when(is_, F.col(f"b.post.{c}")).alias(POST + c) for c in attrs],
    )
    changed = F.lit(False)
    for c in attrs:
        changed = changed | ~F.col(PRE + c).eqNullSafe(F.col(POST + c))
    return rows.where(F.col("op").isin("I", "D") | (F.col("op") == "U") & changed)


def diff_snapshots(old: DataFrame, new: DataFrame, key: Sequence[str]) -> DataFrame:
    """Net changes between two states of a table: one full outer join on the key."""
    attrs = [c for c in old.columns if c not in key]
    a = old.select(*[F.col(c).alias(f"a__{c}") for c in key], *[F.col(c).alias(PRE + c) for c in attrs], F.lit(True).alias("__was"))
    b = new.select(*[F.col(c).alias(f"b__{c}") for c in key], *[F.col(c).alias(POST + c) for c in attrs], F.lit(True).alias("__is"))
    same = F.lit(True)
    for c in key:
        same = same & (F.col(f"a__{c}") == F.col(f"b__{c}"))
    rows = a.join(b, same, "full_outer")
    op = F.when(F.col("__was").isNull(), "I").when(F.col("__is").isNull(), "D").otherwise("U")
    changed = F.lit(False)
    for c in attrs:
        changed = changed | ~F.col(PRE + c).eqNullSafe(F.col(POST + c))
    rows = rows.withColumn("op", op).where((F.col("op") != "U") | changed)
    return rows.select(*[F.coalesce(f"a__{c}", f"b__{c}").alias(c) for c in key], "op", *[PRE + c for c in attrs], *[POST + c for c in attrs])


def entries(net: DataFrame, key: Sequence[str]) -> DataFrame:
    """Net changes as log rows: seq, op, key columns, pre and post structs of the attributes."""
    attrs = [c.removeprefix(PRE) for c in net.columns if c.startswith(PRE)]
    side = lambda prefix, absent: F.when(F.col("op") != absent, F.struct(*[F.col(prefix + c).alias(c) for c in attrs], F.lit(0).alias("__")))
    return net.select(F.lit(0).cast("long").alias("seq"), "op", *key, side(PRE, "I").alias("pre"), side(POST, "D").alias("post"))


class ModificationLog:
    """Append-only log of one table below a path. An append writes its rows and then a mark of the next number, created
    only if it does not exist, which makes the rows visible; ``seq`` orders rows by append, then by the given order."""

    def __init__(self, spark: SparkSession, path: str, schema: StructType, key: Sequence[str]):
        self.spark, self.path, self.schema, self.key = spark, path, schema, list(key)
        self.marks = Folder(spark, f"{path}/marks")

    def append(self, changes: DataFrame, tag: str = "") -> int:
        """changes: op (I, U, D), pre and post (structs of the table's columns; null where there is none), optionally seq.

        tag: a name of these changes; an append of the same name is made once.
        """
        for n in self.marks.names() if tag else []:
            if n.endswith(f".{tag}"):
                return int(n[:12])
        number = self.last() + 1
        order = F.col("seq").cast("long") if "seq" in changes.columns else F.monotonically_increasing_id()
        rows = changes.select(
            (F.lit(number) * F.lit(1 << 44) + order).alias("seq"), "op", *[F.coalesce(F.col(f"post.{c}"), F.col(f"pre.{c}")).alias(c) for c in self.key], "pre", "post"
        )
        name = f"append-{number:012d}-{uuid.uuid4().hex[:8]}"
        rows.write.parquet(f"{self.path}/{name}")
        if not self.marks.create(f"{number:012d}.{tag}" if tag else f"{number:012d}", name):
            raise RuntimeError(f"another writer made append {number}")
        return number

    def last(self) -> int:
        names = self.marks.names()
        return int(names[-1][:12]) if names else 0

    def between(self, low: int, high: int) -> DataFrame:
        """Rows of the appends after low, up to high."""
        paths = [f"{self.path}/{self.marks.text(n)}" for n in self.marks.names() if low < int(n[:12]) <= high]
        if paths:
            return self.spark.read.parquet(*paths)
        none = StructType([StructField("seq", LongType()), StructField("op", StringType()), *[self.schema[c] for c in self.key], StructField("pre", self.schema), StructField("post", self.schema)])
        return self.spark.createDataFrame([], none)

    def since(self, low: int) -> DataFrame:
        return self.between(low, self.last())
