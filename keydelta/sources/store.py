"""Stores: frames written to shared storage, and versioned contents of tables, views and caches."""

from __future__ import annotations

import json
import tempfile
import uuid
from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.delta.apply import _keyed, _match
from keydelta.delta.model import POST, DeltaSchema

_own: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir. Where that is unset a temporary folder of this process takes its place,
    but only with a local master: on a cluster executors would not see it."""
    base = spark.conf.get("spark.checkpoint.dir", "") or ""
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _own:
            _own.append(tempfile.mkdtemp(prefix="keydelta-"))
        base = f"file://{_own[0]}"
    return f"{base.rstrip('/')}/kd-{uuid.uuid4().hex[:12]}"


def spill(df: DataFrame) -> DataFrame:
    """Write and read back: computed once, lineage cut, safe when executors are lost."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Folder:
    """A folder on whatever file system Spark's paths name; small files only."""

    def __init__(self, spark: SparkSession, path: str):
        jvm = spark._jvm
        self.jvm, self.path = jvm, path
        self.fs = jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())

    def _at(self, name: str = ""):
        return self.jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)

    def create(self, name: str, text: str) -> bool:
        """Write a file that must not exist yet, under another name first, so that no reader sees half of it; False if it exists."""
        draft = self._at(f".{name}.{uuid.uuid4().hex}")
        out = self.fs.create(draft, True)
        out.write(bytearray(text.encode()))
        out.close()
        if self.fs.exists(self._at(name)):
            self.fs.delete(draft, False)
            return False
        return bool(self.fs.rename(draft, self._at(name)))

    def names(self) -> list[str]:
        if not self.fs.exists(self._at()):
            return []
        return sorted(n for s in self.fs.listStatus(self._at()) if not (n := s.getPath().getName()).startswith("."))

    def text(self, name: str) -> str:
        stream = self.fs.open(self._at(name))
        try:
            return bytes(self.jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def delete(self, name: str = "") -> None:
        self.fs.delete(self._at(name), True)


class VersionedStore:
    """Contents of a table, view or cache as a base version and the deltas since (merge on read).

    ``commit`` writes one batch's deltas and then one record, created only if no record of that version exists, which
    makes the batch visible at once and names it; a batch that has a record is ignored when it comes again. ``read``
    resolves all batches since the base together: one join per set of ids that deltas name, however many batches there
    are. ``compact`` folds them into a new base, and does so by itself after ``depth`` batches. Versions are never
    overwritten, so readers of an older one are undisturbed.

    Resolution. Every row and delta carries the version that wrote it. A deletion or update acts on rows of earlier
    versions only (inserted rows show final values already); an insertion replaces the row of its key; of several
    updates of an attribute, whatever ids they name, the latest counts.
    """

    def __init__(self, spark: SparkSession, path: str, ids: Sequence[str], depth: int = 16):
        self.spark, self.path, self.ids, self.depth = spark, path, list(ids), depth
        self.records = Folder(spark, f"{path}/commits")

    def create(self, df: DataFrame) -> None:
        df.write.parquet(f"{self.path}/base-0")
        self._record({"version": 0, "batch": None, "base": "base-0", "deltas": [], "seen": []})

    def _record(self, entry: dict) -> bool:
        kind = "base" if entry["base"] else "delta"
        return self.records.create(f"{entry['version']:012d}.{kind}.json", json.dumps(entry))

    def log(self, version: int | None = None) -> list[dict]:
        """Records from the last base (at or before a version) on: at most ``depth`` small files, plus the base's."""
        names = [n for n in self.records.names() if version is None or int(n[:12]) <= version]
        start = max(i for i, n in enumerate(names) if n.endswith(".base.json"))
        return [json.loads(self.records.text(n)) for n in names[start:]]

    def version(self) -> int:
        return int(self.records.names()[-1][:12])

    def version_of(self, batch: str) -> int | None:
        """The version that a batch made, if it is known (compaction remembers the batches of the base before)."""
        log = self.log()
        return next((v for v, b in [*log[0]["seen"], *[(e["version"], e["batch"]) for e in log]] if b == batch), None)

    def commit(self, batch: str, deltas: Sequence[tuple[DeltaSchema, DataFrame]]) -> int:
        if (known := self.version_of(batch)) is not None:
            return known
        version = self.version() + 1
        named = []
        for s, df in deltas:
            name = f"delta-{version}-{uuid.uuid4().hex[:12]}"  # files of an attempt without a record are never read
            df.select(*[c for c in s.columns() if not c.startswith("pre__")]).write.parquet(f"{self.path}/{name}")
            named.append({"name": name, "kind": s.kind, "ids": list(s.ids), "post": list(s.post)})
        if not self._record({"version": version, "batch": batch, "base": None, "deltas": named}):
            raise RuntimeError(f"another writer committed version {version}")
        if len(self.log()) > self.depth:
            self.compact()
        return version

    def read(self, version: int | None = None) -> DataFrame:
        log = self.log(version)
        base = self.spark.read.parquet(f"{self.path}/{log[0]['base']}")
        deltas = [(e["version"], DeltaSchema("", d["kind"], tuple(d["ids"]), (), tuple(d["post"])), self.spark.read.parquet(f"{self.path}/{d['name']}")) for e in log[1:] for d in e["deltas"]]
        return resolve(base, self.ids, deltas) if deltas else base

    def compact(self, buckets: int | None = None) -> int:
        """Fold all deltas into a new base, clustered by the key."""
        log = self.log()
        version = log[-1]["version"] + 1
        df = self.read()
        if self.ids:
            df = df.repartition(buckets, *self.ids) if buckets else df.repartition(*self.ids)
            df = df.sortWithinPartitions(self.ids[0])
        name = f"base-{version}-{uuid.uuid4().hex[:8]}"
        df.write.parquet(f"{self.path}/{name}")
        seen = [[e["version"], e["batch"]] for e in log if e["batch"]]
        if not self._record({"version": version, "batch": None, "base": name, "deltas": [], "seen": seen}):
            raise RuntimeError(f"another writer committed version {version}")
        return version

    def drop(self) -> None:
        Folder(self.spark, self.path).delete()


def _union(frames: Iterable[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), frames)


def resolve(base: DataFrame, ids: Sequence[str], deltas: Sequence[tuple[int, DeltaSchema, DataFrame]]) -> DataFrame:
    """The rows after deltas of several versions: one join per set of ids that deletions and updates name."""
    inserts, others = [], {}
    for version, s, df in deltas:
        at = F.lit(version).alias("__v")
        if s.kind == "ins":
            inserts.append(df.select(*[F.col(c) if c in s.ids else F.col(POST + c).alias(c) for c in base.columns], at))
        else:
            new = [F.struct(at, F.col(POST + c).cast(base.schema[c].dataType).alias("value")).alias(f"__new_{c}") for c in s.post if c in base.columns]
            others.setdefault(s.ids, []).append(df.select(*[F.col(c).alias(f"__k_{c}") for c in s.ids], F.lit(version if s.kind == "del" else -1).alias("__gone"), *new))
    rows = base.withColumn("__v", F.lit(0))
    if inserts:
        fresh = _union(inserts)
        if ids:
            fresh = fresh.groupBy(*ids).agg(F.max_by(F.struct(*[F.col(c).alias(c) for c in fresh.columns]), "__v").alias("__r")).select("__r.*")
            rows = rows.join(_keyed(fresh, ids), _match(ids), "left_anti")
        else:
            rows = rows.limit(0)
        fresh = fresh.select(*[F.col(c).cast(base.schema[c].dataType).alias(c) for c in base.columns], "__v")
        rows = rows.unionByName(fresh)
    kept: dict[str, list[Column]] = {c: [F.struct(F.col("__v"), F.col(c).alias("value"))] for c in base.columns}
    alive = F.lit(True)
    for i, (keys, frames) in enumerate(others.items()):
        both = _union(frames)
        touched = [c for c in base.columns if f"__new_{c}" in both.columns]
        aggs = [F.max("__gone").alias(f"__gone{i}"), *[F.max_by(f"__new_{c}", F.col(f"__new_{c}.__v")).alias(f"__new{i}_{c}") for c in touched]]
        latest = both.groupBy(*[f"__k_{c}" for c in keys]).agg(*aggs) if keys else both.agg(*aggs)
        rows = rows.join(latest, _match(keys), "left").drop(*[f"__k_{c}" for c in keys])
        alive = alive & (F.coalesce(f"__gone{i}", F.lit(-1)) <= F.col("__v"))
        for c in touched:
            kept[c].append(F.col(f"__new{i}_{c}"))

    def last(c: str) -> Column:
        out = kept[c][0]
        for x in kept[c][1:]:
            out = F.when(F.coalesce(x["__v"], F.lit(-1)) > out["__v"], x).otherwise(out)
        return out["value"].alias(c)

    return rows.where(alive).select(*[last(c) if len(kept[c]) > 1 else F.col(c) for c in base.columns])

