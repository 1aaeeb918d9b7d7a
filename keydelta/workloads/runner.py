"""One maintained view of a workload: load, change, maintain by a method, and its oracle."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.baselines.recompute import recompute
from keydelta.baselines.row_delta import RowDelta
from keydelta.capture.log import diff_snapshots, entries, net_changes
from keydelta.delta.model import POST, PRE
from keydelta.functions.registered import register
from keydelta.plans.keys import infer_keys
from keydelta.plans.nodes import Node, Scan
from keydelta.plans.script import Executor, Options, Run, Script, generate
from keydelta.sources.relations import FOREIGN_KEYS, RELATIONS, views
from keydelta.sources.store import spill
from keydelta.workloads.mixes import MIXES, SPARK_FORMS


@dataclass
class Case:
    """plan(): a fresh view plan. sql: the view over relation names, for the oracle. show: output column -> expression
    (of both). more: further relations (name -> key, SQL)."""

    plan: object
    sql: str
    mix: str
    show: dict[str, str]
    more: dict[str, tuple[list[str], str]] = field(default_factory=dict)
    options: Options = Options(fks=FOREIGN_KEYS)
    method: str = "key"
    changes: dict[str, str] | None = None

    def mix_sql(self) -> dict[str, str]:
        return self.changes if self.changes is not None else MIXES[self.mix]

    def run_sql(self) -> dict[str, str]:
        """The same batch as Spark runs it."""
        return self.mix_sql() if self.changes is not None else self.mix_sql() | SPARK_FORMS.get(self.mix, {})

    def relations(self) -> dict[str, tuple[list[str], str]]:
        return RELATIONS | self.more


@dataclass
class Loaded:
    plan: Node
    bases: dict[str, DataFrame]
    nets: dict[str, DataFrame]
    posts: dict[str, DataFrame]
    keys: dict[str, list[str]]


def load(spark: SparkSession, sf_dir: str, case: Case, materialise: bool = False, kept: dict[str, DataFrame] | None = None) -> Loaded:
    """kept: relations written already, by their SQL, for cases that share some; new ones are added."""
    plan: Node = infer_keys(case.plan())
    rel = case.relations()
    scans = [n.table for n in plan.walk() if isinstance(n, Scan)]
    if not kept:
        views(spark, sf_dir, {"customer"} if "follows" in scans else ())
    register(spark)
    used = sorted(set(scans))
    kept = {} if kept is None else kept
    bases = {t: kept[rel[t][1]] if rel[t][1] in kept else spark.sql(rel[t][1]) for t in used}
    # a derived relation that the plan names twice is read by every query of the script; it is derived once
    bases = {t: spill(df) if rel[t][1] not in kept and (materialise or t in case.more and scans.count(t) > 1) else df for t, df in bases.items()}
    if materialise:
        kept.update({rel[t][1]: df for t, df in bases.items()})
    nets, posts = {}, {}
    for t, sql in case.run_sql().items():
        if t in bases:
            bases[t].createOrReplaceTempView(f"before_{t}")
            posts[t] = spark.sql(sql.replace("{t}", f"before_{t}"))
            key, attrs = rel[t][0], [c for c in bases[t].columns if c not in rel[t][0]]
            logged = entries(diff_snapshots(bases[t], posts[t], key), key)  # capture by comparison; the log is netted like any other
            nets[t] = spill(net_changes(logged, key, attrs))
    return Loaded(plan, bases, nets, posts, {t: rel[t][0] for t in used})


def kinds_of(nets: dict[str, DataFrame]) -> dict[str, set[str]]:
    """Kinds of change in a batch, by table, and the columns that its updates touch: three rows at most from each."""
    out = {}
    for t, net in nets.items():
        attrs = [c.removeprefix(PRE) for c in net.columns if c.startswith(PRE)]
        rows = net.groupBy("op").agg(F.lit(True).alias("__any"), *[F.max(~F.col(PRE + c).eqNullSafe(F.col(POST + c))).alias(c) for c in attrs]).collect()
        out[t] = {r["op"] for r in rows} | {f"U:{c}" for r in rows if r["op"] == "U" for c in attrs if r[c]}
    return out


def prestates(script: Script, on: Loaded) -> dict[str, DataFrame]:
    """The view and its caches before the batch, stored; each is computed from those below it."""
    given: dict[str, DataFrame] = {}
    done: dict[int, tuple[DataFrame, Node]] = {}
    for node in reversed([n for n in on.plan.walk() if id(n) in script.stored]):
        given[script.stored[id(node)]] = df = spill(recompute(node, on.bases, done))
        done[id(node)] = (df, node)
    return given


def maintain(case: Case, on: Loaded, stores: bool = True) -> tuple[Run, object]:
    """Run the key-delta script against stored pre-states of the view and its caches."""
    script = generate(on.plan, case.options, kinds_of(on.nets))
    given = {}
    if stores:
        given = prestates(script, on)
    ex = Executor(script, on.bases, on.nets, given, on.keys, spill)
    return ex.run(), script


def shown(case: Case, df: DataFrame) -> DataFrame:
    return df.select(*[F.expr(e).alias(n) for n, e in case.show.items()])


def result(spark: SparkSession, sf_dir: str, case: Case) -> DataFrame:
    on = load(spark, sf_dir, case)
    if case.method == "recompute":
        return shown(case, recompute(on.plan, on.bases | on.posts))
    if case.method == "row":
        view = spill(recompute(on.plan, on.bases))
        return shown(case, RowDelta(on.plan, on.bases, on.nets, on.keys, view).maintained(view))
    run, _ = maintain(case, on)
    return shown(case, run.stores["view"])


def oracle(case: Case) -> str:
    """DuckDB SQL: the view recomputed over the relations after the batch."""
    rel, mix = case.relations(), case.mix_sql()
    ctes = []
    for name, (_, sql) in rel.items():
        if name in mix:
            ctes.append(f"before_{name} AS ({sql})")
            ctes.append(f"{name} AS ({mix[name].replace('{t}', f'before_{name}')})")
        else:
            ctes.append(f"{name} AS ({sql})")
    cols = ", ".join(f"{e} AS {n}" for n, e in case.show.items())
    return f"WITH {', '.join(ctes)}\nSELECT {cols} FROM ({case.sql}) v"
