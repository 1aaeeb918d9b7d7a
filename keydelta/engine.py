"""The engine: views defined once, modifications logged as they happen, maintenance when it is asked for.

View-definition time: the script is generated from the plan and the declared
keys, kept as text beside the view, and the view and its caches are computed and
stored. Modification time: changes of a table are appended to its log; nothing
else is read or written (with ``eager``, maintenance follows at once).
Maintenance time: what the logs hold since the last batch is netted, the deltas
of every cache and view are computed and committed to their stores, then the
tables take their changes.

Every commit names its batch, so a batch that was broken off midway is run again
as a whole: a store that holds it already is read as it was before and ignores
the repeated commit.
"""

from __future__ import annotations

import json
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.baselines.recompute import recompute
from keydelta.capture.log import ModificationLog, net_changes
from keydelta.capture.overlay import roll_forward
from keydelta.delta.model import POST, DeltaSchema
from keydelta.plans.keys import infer_keys
from keydelta.plans.nodes import Node, Scan
from keydelta.plans.script import Executor, Options, Script, generate
from keydelta.sources.relations import validate_key
from keydelta.sources.store import Folder, VersionedStore, spill


@dataclass
class Table:
    key: list[str]
    attrs: list[str]
    fks: list[tuple[list[str], str]]
    store: VersionedStore
    log: ModificationLog


@dataclass
class View:
    plan: Node
    script: Script
    stores: dict[str, VersionedStore]


class Engine:
    """Tables, logs and views below one folder that driver and executors share."""

    def __init__(self, spark: SparkSession, path: str, eager: bool = False):
        self.spark, self.path, self.eager = spark, path, eager
        self.tables: dict[str, Table] = {}
        self.views: dict[str, View] = {}
        self.scripts = Folder(spark, f"{path}/scripts")
        self.batches = Folder(spark, f"{path}/batches")
        self.seconds: dict[str, float] = {}

    # --- view-definition time -------------------------------------------------------------------------------

    def register_table(self, name: str, df: DataFrame, key: Sequence[str], fks: Sequence[tuple[Sequence[str], str]] = ()) -> None:
        """Store a base table. fks: (columns, table whose key they hold)."""
        validate_key(df, list(key))
        store = VersionedStore(self.spark, f"{self.path}/tables/{name}", key)
        store.create(df)
        attrs = [c for c in df.columns if c not in key]
        self.tables[name] = Table(list(key), attrs, [(list(c), t) for c, t in fks], store, ModificationLog(self.spark, f"{self.path}/log/{name}", df.schema, list(key)))

    def create_view(self, name: str, plan: Node, options: Options = Options()) -> None:
        infer_keys(plan)
        script = generate(plan, options)
        bases = {t: self.tables[t].store.read() for t in self._tables_of(plan)}
        stores = {}
        for node in plan.walk():
            if store := script.stored.get(id(node)):
                stores[store] = VersionedStore(self.spark, f"{self.path}/views/{name}/{store}", node.ids)
                stores[store].create(recompute(node, bases))
        self.views[name] = View(plan, script, stores)
        kept = {"steps": [list(r) for r in script.rows()], "operators": script.size(), "reads": script.reads(), "stores": {s: v.ids for s, v in stores.items()}}
        if not self.scripts.create(f"{name}.json", json.dumps(kept)):
            raise ValueError(f"view {name} exists")

    def drop_view(self, name: str) -> None:
        self.views.pop(name)
        self.scripts.delete(f"{name}.json")
        Folder(self.spark, f"{self.path}/views/{name}").delete()

    def explain_script(self, name: str) -> str:
        """The kept script, a line per step."""
        kept = json.loads(self.scripts.text(f"{name}.json"))
        return "\n".join(f"{i}: {action} {target} {kind} by ({ids}) sets ({post})" if kind else f"{i}: {action} {target}" for i, action, target, kind, ids, post in kept["steps"])

    # --- modification time ----------------------------------------------------------------------------------

    def log(self, table: str, changes: DataFrame, tag: str = "") -> None:
        """Append modifications of a table: columns op (I, U, D), pre and post (structs of the table's columns), in the order
        of an optional column seq. tag: a name under which they are appended once, however often they come."""
        self.tables[table].log.append(changes, tag)
        if self.eager:
            self.maintain()

    def now(self, table: str) -> DataFrame:
        """A table's contents with everything that is logged, maintained yet or not."""
        t = self.tables[table]
        waiting = t.log.between(self._state().get(table, 0), t.log.last())
        return roll_forward(t.store.read(), net_changes(waiting, t.key, t.attrs), t.key)

    # --- maintenance time -----------------------------------------------------------------------------------

    def maintain(self) -> dict[str, float]:
        """Bring all views up to date; seconds by kind of step."""
        done = self._state()
        upto = {n: t.log.last() for n, t in self.tables.items()}
        changed = [n for n in self.tables if upto[n] > done.get(n, 0)]
        if not changed:
            return {}
        batch = "batch-" + "-".join(f"{n}.{upto[n]}" for n in sorted(changed))
        began = time.perf_counter()
        nets = {n: spill(net_changes(self.tables[n].log.between(done.get(n, 0), upto[n]), self.tables[n].key, self.tables[n].attrs)) for n in changed}
        kinds = {n: {r["op"] for r in net.select("op").distinct().collect()} for n, net in nets.items()}  # three rows at most
        seconds = {"capture": time.perf_counter() - began}
        before = {n: self._before(self.tables[n].store, batch) for n in self.tables}
        for view in self.views.values():
            used = self._tables_of(view.plan)
            script = generate_as(view, kinds)
            given = {s: self._before(v, batch) for s, v in view.stores.items()}
            ex = Executor(script, {t: before[t] for t in used}, {t: n for t, n in nets.items() if t in used}, given, {t: self.tables[t].key for t in used}, spill)
            run = ex.run(apply=False)
            for kind, s in run.seconds.items():
                seconds[kind] = seconds.get(kind, 0.0) + s
            for store, held in view.stores.items():
                began = time.perf_counter()
                held.commit(batch, [(s, df) for n, (s, df) in run.deltas.items() if n.split(":")[0] == store])
                kind = "apply_view" if store == "view" else "apply_cache"
                seconds[kind] = seconds.get(kind, 0.0) + time.perf_counter() - began
        for n in changed:
            self.tables[n].store.commit(batch, self._table_deltas(n, nets[n]))
        self.batches.create(f"{len(self.batches.names()):012d}.json", json.dumps(done | {n: upto[n] for n in changed}))
        self.seconds = seconds
        return seconds

    def read(self, name: str, order: Sequence[str | Column] = (), limit: int | None = None) -> DataFrame:
        """A view's rows; order and limit act on the stored view, where a limit over an order is a top-k per task first."""
        df = self.views[name].stores["view"].read()
        df = df.orderBy(*order) if order else df
        return df if limit is None else df.limit(limit)

    def costs(self) -> dict[str, float]:
        """Seconds of the last maintenance: capture, computing deltas, updating caches, updating views."""
        return dict(self.seconds)

    # --- inside ---------------------------------------------------------------------------------------------

    def _tables_of(self, plan: Node) -> list[str]:
        return sorted({n.table for n in plan.walk() if isinstance(n, Scan)})

    def _state(self) -> dict[str, int]:
        names = self.batches.names()
        return json.loads(self.batches.text(names[-1])) if names else {}

    def _before(self, store: VersionedStore, batch: str) -> DataFrame:
        known = store.version_of(batch)
        return store.read() if known is None else store.read(known - 1)

    def _table_deltas(self, name: str, net: DataFrame) -> list[tuple[DeltaSchema, DataFrame]]:
        t = self.tables[name]
        key, attrs = tuple(t.key), tuple(t.attrs)
        rows = net.where(F.col("op") != "D").select(*key, *[POST + c for c in attrs])
        return [(DeltaSchema(name, "del", key), net.where(F.col("op") == "D").select(*key)), (DeltaSchema(name, "ins", key, (), attrs), rows)]


def generate_as(view: View, kinds: dict[str, set[str]], make: Callable = generate) -> Script:
    """The view's script for a batch of these kinds of change: the plan and its stores stay, steps that cannot occur go."""
    return make(view.plan, view.script.options, kinds)
