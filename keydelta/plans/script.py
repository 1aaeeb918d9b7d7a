"""Passes 2 and 3: instantiate rules bottom-up, cut queries at caches, and run the resulting script.

A script computes the deltas of every cache and of the view from the base
deltas, all before anything is applied, so no query can read a store that has
been rolled forward; then it applies them.
"""

from __future__ import annotations

import time
from collections.abc import Collection, Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from keydelta.capture.schemas import base_schemas, instances
from keydelta.delta.apply import apply_all
from keydelta.delta.model import DeltaSchema
from keydelta.operators import aggregate, relational  # noqa: F401  (registers the rules)
from keydelta.operators.base import Derived, Known, rule_of, united
from keydelta.plans.compile import Compiler
from keydelta.plans.keys import infer_keys, many_to_many
from keydelta.plans.minimize import minimize, reads, size, tables
from keydelta.plans.nodes import Concat, DeltaRef, Empty, GroupAgg, Node, Scan, State


@dataclass(frozen=True)
class Options:
    """cache: 'auto' (inputs of groupings unless a many-to-many join is inside), 'always' or 'never'.

    fks: per table, (columns, table whose key they hold), as evidence besides the keys of scans and groupings.
    """

    cache: str = "auto"
    minimize: bool = True
    schemas: str = "grouped"
    keep_pre: bool = True
    agg_rules: str = "auto"
    fks: tuple[tuple[str, tuple[str, ...], str], ...] = ()


@dataclass
class Step:
    """action: compute (a delta of ``target``) or apply (all deltas of ``target``)."""

    action: str
    target: str
    name: str = ""
    schema: DeltaSchema | None = None
    query: Node | None = None


@dataclass
class Script:
    plan: Node
    steps: list[Step]
    stored: dict[int, str]  # id of node -> name of its store
    options: Options
    deltas: dict[int, list[Derived]] = field(default_factory=dict)

    def rows(self) -> list[tuple[int, str, str, str, str, str]]:
        """(step, action, target, kind, ids, post) for people and tests."""
        out = []
        for i, s in enumerate(self.steps):
            d = s.schema
            out.append((i, s.action, s.target, d.kind if d else "", ",".join(d.ids) if d else "", ",".join(d.post) if d else ""))
        return out

    def size(self) -> int:
        """Operators of all queries, states counted as the plans that compute them."""
        return sum(size(s.query, self.stored) for s in self.steps if s.query is not None)

    def tables(self) -> list[str]:
        """Base tables that the queries read, by mention."""
        return [t for s in self.steps if s.query is not None for t in tables(s.query, self.stored)]

    def shared(self) -> set[int]:
        """Groupings that several steps use: what changed per group gives updated, emptied and new groups."""
        found: dict[int, int] = {}
        for s in self.steps:
            if s.query is not None:
                for i in {id(n) for n in s.query.walk() if isinstance(n, GroupAgg)}:
                    found[i] = found.get(i, 0) + 1
        return {i for i, n in found.items() if n > 1}

    def reads(self) -> int:
        """Tables and stores that the queries read."""
        return sum(reads(s.query, self.stored) for s in self.steps if s.query is not None)


def place_caches(plan: Node, options: Options) -> list[Node]:
    """Inputs of groupings, the view apart; with 'auto', those that repeat no side of a join many times over."""
    if options.cache == "never":
        return []
    inputs = [n.child for n in plan.walk() if isinstance(n, GroupAgg) and not isinstance(n.child, Scan)]
    return [n for n in inputs if options.cache == "always" or not many_to_many(n, options.fks)]


def generate(plan: Node, options: Options = Options(), changed: Collection[str] | Mapping[str, Collection[str]] | None = None) -> Script:
    """The maintenance script of a view. ``changed``: tables that can change (default all), or the kinds of change
    (I, U, D) that each table can have, as known of an append-only table or of a deferred batch; kinds U:x tell the
    columns x that updates can touch (any, if there is none)."""
    infer_keys(plan)
    caches = place_caches(plan, options)
    stored = {id(n): f"cache{i}" for i, n in enumerate(caches)} | {id(plan): "view"}
    script = Script(plan, [], stored, options)
    done: dict = {}  # rewrites, shared by all queries of the script

    def merged(found: list[Derived]) -> list[Derived]:
        """One delta per (kind, ids, pre, post): keeps the number of queries polynomial."""
        by: dict[tuple, list[Derived]] = {}
        for d in found:
            by.setdefault((d.schema.kind, d.schema.ids, d.schema.pre, d.schema.post), []).append(d)
        out = []
        for ds in by.values():
            first = ds[0]
            if len(ds) == 1:
                out.append(first)
            else:
                s = first.schema
                out.append(united(DeltaSchema(s.relation, s.kind, s.ids, s.pre, s.post, all(d.schema.tight for d in ds)), ds, Concat([d.query for d in ds])))
        return out

    def visit(node: Node) -> list[Derived]:
        if isinstance(node, Scan):
            found = []
            if changed is None or node.table in changed:
                kinds = changed[node.table] if isinstance(changed, Mapping) else "IUD"
                for i, s in enumerate(base_schemas(plan, node, options.schemas)):
                    if {"ins": "I", "upd": "U", "del": "D"}[s.kind] not in kinds:
                        continue
                    moved = {k[2:] for k in kinds if k.startswith("U:")}
                    if s.kind == "upd" and moved and not moved & {node.names[c] for c in s.post}:
                        continue
                    if not options.keep_pre:
                        s = DeltaSchema(s.relation, s.kind, s.ids, (), s.post, s.tight)
                    ref = DeltaRef(f"base:{id(node)}:{i}", s.columns())
                    ref.scan, ref.schema = node, s
                    found.append(Derived(s, ref).learn(node, after=s.kind != "del", before=s.kind != "ins", fresh=s.kind == "ins"))
        else:
            per_child = [visit(c) for c in node.children]
            rule, whole = rule_of(node)
            if whole is not None:
                found = whole(node, per_child[0], options) if per_child[0] else []
            else:
                found = [out for k, ds in enumerate(per_child) for d in ds for out in rule(node, k, d)]
            found = merged(found)
        if id(node) in stored:
            named = []
            for i, d in enumerate(found):
                query = minimize(d.query, done, stored) if options.minimize else d.query
                if isinstance(query, Empty):
                    continue  # nothing can come of it
                name = f"{stored[id(node)]}:{i}"
                script.steps.append(Step("compute", stored[id(node)], name, d.schema, query))
                ref, k = DeltaRef(name, d.schema.columns()), d.known
                ref.known = Known(d.schema, ref, k.named, k.after, k.before, k.fresh)
                named.append(Derived(d.schema, ref))
            found = named
        script.deltas[id(node)] = found
        return found

    visit(plan)
    # computed bottom-up, applied when all are known
    script.steps += [Step("apply", stored[id(n)]) for n in [*caches, plan]]
    return script


@dataclass
class Run:
    """Results of one run: deltas by name, new contents by store, seconds by kind of step."""

    deltas: dict[str, tuple[DeltaSchema, DataFrame]]
    stores: dict[str, DataFrame]
    seconds: dict[str, float]


class Executor:
    """Runs a script against base tables, their net changes, and the stores as they were.

    bases and nets: table -> DataFrame in the table's names. stores: name -> DataFrame before the batch; a missing
    one is computed from the bases. materialise, if given, writes each computed delta (spill) before it is used.
    """

    def __init__(self, script: Script, bases: Mapping[str, DataFrame], nets: Mapping[str, DataFrame], stores: Mapping[str, DataFrame], keys: Mapping[str, list[str]], materialise=None):
        self.script, self.bases, self.nets, self.given = script, bases, nets, dict(stores)
        self.keys, self.materialise = keys, materialise or (lambda df: df)
        self.refs: dict[str, DataFrame] = {}
        self.states: dict[tuple[int, str], DataFrame] = {}
        self.posts: dict[str, DataFrame] = {}
        self.compiler = Compiler(self.resolve, script.shared(), self.materialise)
        self.compiler.narrow = lambda leaf: isinstance(leaf, State) and not isinstance(leaf.node, Scan) and id(leaf.node) not in script.stored

    def base(self, table: str, when: str) -> DataFrame:
        old = self.bases[table]
        if when == "pre" or table not in self.nets:
            return old
        if table not in self.posts:
            from keydelta.capture.overlay import roll_forward

            self.posts[table] = roll_forward(old, self.nets[table], self.keys[table])
        return self.posts[table]

    def resolve(self, leaf: Node) -> DataFrame:
        if isinstance(leaf, DeltaRef):
            if leaf.name not in self.refs:
                scan, schema = leaf.scan, leaf.schema
                net = self.nets.get(scan.table)
                if net is None:
                    rows = self.state(scan, "pre").where("false")
                    from pyspark.sql import functions as F

                    rows = rows.select(*[F.col(c.split("__", 1)[1] if c.startswith(("pre__", "post__")) else c).alias(c) for c in schema.columns()])
                    self.refs[leaf.name] = rows
                else:
                    self.refs[leaf.name] = instances(net, scan, schema)
            return self.refs[leaf.name]
        if isinstance(leaf, State):
            return self.state(leaf.node, leaf.when)
        return self.state(leaf, "pre")

    def state(self, node: Node, when: str) -> DataFrame:
        at = (id(node), when)
        if at not in self.states:
            self.states[at] = self._state(node, when)
        return self.states[at]

    def _state(self, node: Node, when: str) -> DataFrame:
        if isinstance(node, Scan):
            from pyspark.sql import functions as F

            return self.base(node.table, when).select(*[F.col(c).alias(n) for n, c in node.names.items()])
        name = self.script.stored.get(id(node))
        if name in self.given and when == "pre":
            return self.given[name]
        if name in self.given:
            deltas = [(d.schema, self.resolve(d.query)) for d in self.script.deltas[id(node)]]
            return apply_all(self.given[name], node.ids, deltas)
        inner = Compiler(lambda leaf: self.state(leaf, when))
        for child in node.children:
            inner.done[id(child)] = (self.state(child, when), child)
        return inner._compile(node)

    def run(self, apply: bool = True, force: bool = False) -> Run:
        """Compute all deltas, then the stores' new contents. apply=False: the caller commits the deltas itself. force: new
        contents are written (materialise) as their step comes, so that the seconds are those of the work and not of planning."""
        seconds: dict[str, float] = {}
        out: dict[str, tuple[DeltaSchema, DataFrame]] = {}
        stores: dict[str, DataFrame] = {}
        by_name = {name: node for node in self.script.plan.walk() if (name := self.script.stored.get(id(node)))}
        for step in self.script.steps:
            began = time.perf_counter()
            if step.action == "compute":
                df = self.materialise(self.compiler(step.query))
                self.refs[step.name] = df
                out[step.name] = (step.schema, df)
                kind = "compute"
            elif not apply:
                continue
            else:
                node = by_name[step.target]
                own = [out[d.query.name] for d in self.script.deltas[id(node)]]
                after = apply_all(self.state(node, "pre"), node.ids, own)
                stores[step.target] = self.materialise(after) if force else after
                kind = "apply_view" if step.target == "view" else "apply_cache"
            seconds[kind] = seconds.get(kind, 0.0) + time.perf_counter() - began
        return Run(out, stores, seconds)


