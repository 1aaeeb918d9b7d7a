"""Queries that show the engine itself: deltas, keys, schemas, scripts, rewrites, costs, baselines and streams."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keydelta.baselines import higher_order
from keydelta.baselines.recompute import recompute
from keydelta.baselines.row_delta import RowDelta
from keydelta.capture.log import diff_snapshots, net_changes
from keydelta.capture.schemas import base_schemas, instances
from keydelta.cost.meter import key_cost, row_cost
from keydelta.cost.model import agg_speedup, estimate, row_wins, spj_speedup
from keydelta.delta.checks import dummy_rows, violations
from keydelta.delta.model import DeltaSchema
from keydelta.engine import Engine
from keydelta.operators.base import Derived, rows_of
from keydelta.plans import minimize as mini
from keydelta.plans.compile import Compiler
from keydelta.plans.keys import describe, infer_keys
from keydelta.plans.nodes import AntiJoin, DeltaRef, Join, Node, Project, Scan, Select, SemiJoin, State
from keydelta.plans.script import Executor, Options, generate
from keydelta.sources.relations import FOREIGN_KEYS, FORMATS, RELATIONS, from_files, views
from keydelta.sources.store import VersionedStore, shared_dir, spill
from keydelta.streaming import capture
from keydelta.workloads import running
from keydelta.workloads.runner import Case, kinds_of, load, maintain, oracle, prestates


def _named(name: str) -> Case:
    return running.CASES[name]


def delta_spj_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The key-delta of the view itself: one row per changed part."""
    run, _ = maintain(_named("kd_spj_price"), load(spark, sf_dir, _named("kd_spj_price")))
    (schema, df), = [x for x in run.deltas.values() if x[0].kind == "upd" and x[0].post == ("price",)]
    return df.select("pid", F.col("pre__price").cast("double").alias("pre"), F.col("post__price").cast("double").alias("post"))


def delta_row_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The row-delta of the view: one row per view row."""
    on = load(spark, sf_dir, _named("kd_spj_price"))
    _, plus = RowDelta(on.plan, on.bases, on.nets, on.keys).change(on.plan)
    return plus.select("did", "pid", F.col("price").cast("double").alias("price"))


def _chain_log(spark: SparkSession) -> DataFrame:
    """Every pair of modifications of one row, dealt over the parts, as (seq, op, id, pre, post)."""
    pairs = [  # by key modulo 8; each step: op, pre, post as additions to the part's size, None where there is none
        [("I", None, 0), ("U", 0, 1)], [("I", None, 0), ("D", 0, None)], [("U", 0, 1), ("U", 1, 2)], [("U", 0, 1), ("D", 1, None)],
        [("D", 0, None), ("I", None, 0)], [("D", 0, None), ("I", None, 1)], [("U", 0, 1), ("U", 1, 0)], [("U", "null", 0)],
    ]
    value = lambda x: "CAST(NULL AS STRUCT<v: BIGINT>)" if x is None else f"named_struct('v', {'CAST(NULL AS BIGINT)' if x == 'null' else f'size + {x}L'})"
    step = lambda i, op, pre, post: f"named_struct('seq', {i}L, 'op', '{op}', 'pre', {value(pre)}, 'post', {value(post)})"
    cases = " ".join(f"WHEN {k} THEN array({', '.join(step(i, *s) for i, s in enumerate(steps))})" for k, steps in enumerate(pairs))
    parts = spark.sql(RELATIONS["part_k"][1])
    return parts.select(F.col("pid").alias("id"), F.explode(F.expr(f"CASE pid % 8 {cases} END")).alias("s")).select("s.seq", "s.op", "id", "s.pre", "s.post")


def net_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    net = net_changes(_chain_log(spark), ["id"], ["v"])
    return net.select("id", "op", F.col("pre__v").alias("pre"), F.col("post__v").alias("post"))


def key_inference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The inferred key of every intermediate result, its rows, and how many values of the key they hold: as many."""
    on = load(spark, sf_dir, _named("kd_antijoin_right"))

    def visit(node: Node, path: str) -> list[DataFrame]:
        (_, operator, ids), *_ = describe(node)
        rows = recompute(node, on.bases)
        keys = rows.groupBy(*node.ids).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("rows"), F.count("*").alias("keys"))
        here = keys.select(F.lit(path).alias("path"), F.lit(operator).alias("operator"), F.lit(ids).alias("ids"), "rows", "keys")
        return [here, *[x for i, c in enumerate(node.children) for x in visit(c, f"{path}.{i}")]]

    return reduce(DataFrame.unionByName, visit(on.plan, "0"))


def base_schema_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The schemas of the deltas of every base relation, and the instances that the mixed batch has of each."""
    on = load(spark, sf_dir, _named("kd_agg_mixed"))
    out = None
    for n in on.plan.walk():
        for s in base_schemas(on.plan, n) if isinstance(n, Scan) else []:
            named = [F.lit(x).alias(c) for c, x in (("relation", n.table), ("kind", s.kind), ("ids", ",".join(s.ids)), ("post", ",".join(s.post)))]
            part = instances(on.nets[n.table], n, s).agg(F.count("*").alias("n")).select(*named, "n")
            out = part if out is None else out.unionByName(part)
    return out


def script_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The aggregate view under price updates: cache delta, view delta, apply cache, apply view, and the rows that each makes."""
    case = _named("kd_agg_price")
    run, script = maintain(case, load(spark, sf_dir, case))
    out = None
    for i, s in enumerate(script.steps):
        made = run.deltas[s.name][1] if s.action == "compute" else run.stores[s.target]
        named = [F.lit(x).alias(c) for c, x in (("step", i), ("action", s.action), ("target", s.target), ("kind", s.schema.kind if s.schema else ""), ("ids", ",".join(s.schema.ids) if s.schema else ""))]
        part = made.agg(F.count("*").alias("n")).select(*named, "n")
        out = part if out is None else out.unionByName(part)
    return out


def _rules(spark: SparkSession):
    """(name, query, how its leaves resolve) of every rewrite over the parts after a batch, with nulls; and of the same
    queries over an update that names rows which are not there, of which nothing is known."""
    rel = infer_keys(Scan("r", {"pid": "pid", "price": "price", "brand": "brand"}, ["pid"]))
    state = State(rel, "post")
    part = spark.sql(RELATIONS["part_k"][1])
    post = part.selectExpr("pid", "CASE WHEN pid % 10 <> 2 THEN price END AS price", "CASE WHEN pid % 10 <> 3 THEN brand END AS brand").where("pid % 10 < 8")
    final = post.selectExpr("pid", "price AS post__price", "brand AS post__brand")
    absent = part.where("pid % 10 = 8")
    frames = {
        "ins": final.where("pid % 10 IN (2, 4)"), "del": absent.select("pid"), "upd": final.where("pid % 10 IN (1, 3)"),
        "loose": final.where("pid % 10 = 1").union(absent.selectExpr("pid", "CAST(9999 AS DECIMAL(12,2))", "'z'")),
    }
    frames = {k: spill(df) for k, df in frames.items()}
    rows: list[tuple[str, Node]] = []
    for k in frames:
        s = DeltaSchema("r", "upd" if k == "loose" else k, ("pid",), (), () if k == "del" else ("price", "brand"))
        d = Derived(s, DeltaRef(k, s.columns()))
        if k != "loose":
            d = d.learn(rel, after=k != "del")
        new = rows_of(d) if k != "del" else d.query
        named = Project(new, {f"k__{c}": c for c in new.columns()})
        picked = Select(named, "k__price > 1000") if k != "del" else named
        chosen = Select(Project(state, {f"r_{c}": c for c in rel.columns()}), "r_price > 1000")
        rows += [
            (f"{k} semi R", SemiJoin(d.query, chosen, "pid <=> r_pid")), (f"{k} anti R", AntiJoin(d.query, chosen, "pid <=> r_pid")),
            (f"R semi {k}", SemiJoin(state, picked, "pid <=> k__pid")), (f"{k} join R", Project(Join(named, state, "k__pid <=> pid"), {c: c for c in rel.columns()})),
        ]
        if k == "del":
            rows.append(("R anti del", AntiJoin(state, named, "pid <=> k__pid")))
    return rows, lambda n: frames[n.name] if isinstance(n, DeltaRef) else post


def minimizer_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per rewrite: rows by which the minimised query differs (none), and whether it still reads the relation (if loose)."""
    views(spark, sf_dir)
    rows, leaf = _rules(spark)
    out = None
    for name, before in rows:
        after = mini.minimize(before)
        left = any(isinstance(n, State) for n in after.walk())
        a, b = Compiler(leaf)(before), Compiler(leaf)(after)
        cols = sorted(a.columns)
        a, b = a.select(*cols), b.select(*cols)
        diff = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences"))
        part = diff.select(F.lit(name).alias("rule"), "differences", F.lit(left and name != "R anti del").alias("reads_relation"))
        out = part if out is None else out.unionByName(part)
    return out


SIZED = ("kd_spj_mixed", "kd_agg_mixed", "kd_having", "kd_minmax", "kd_outer", "kd_count", "kd_antijoin_right", "kd_project_fn", "kd_selfjoin_alias", "kd_agg_relink", "op_turns", "op_window_rank")


def sizes() -> list[tuple[str, int, int, int, int, float]]:
    """view, operators before and after minimisation, tables and stores read before and after, milliseconds to generate."""
    out = []
    for name in SIZED:
        case = _named(name)
        plain = generate(case.plan(), replace(case.options, minimize=False))
        began = time.perf_counter()
        small = generate(case.plan(), case.options)
        out.append((name, plain.size(), small.size(), plain.reads(), small.reads(), round(1000 * (time.perf_counter() - began), 1)))
    return out


def script_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the scripts, and the rows of the given tables that their queries read before and after minimisation, every
    mention of a table counted."""
    views(spark, sf_dir)
    scripts = {n: [generate(_named(n).plan(), replace(_named(n).options, minimize=m)) for m in (False, True)] for n in SIZED}
    held = {t: spark.sql(RELATIONS[t][1]).count() for t in {t for pair in scripts.values() for s in pair for t in s.tables()}}
    rows = [(*r, *[sum(held[t] for t in s.tables()) for s in scripts[r[0]]]) for r in sizes()]
    return spark.createDataFrame(rows, "view string, before int, after int, reads_before int, reads_after int, ms double, rows_before long, rows_after long")


def cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The model at every part's own costs: a from its links f (1 + f + 2 f for two joins), p from those of chosen devices."""
    views(spark, sf_dir)
    links = spark.sql(f"{RELATIONS['link'][1]}").join(spark.sql(RELATIONS["device"][1]), F.expr("ldid = did"))
    own = links.groupBy("lpid").agg((3 * F.count("*") + 1).cast("double").alias("a"), F.count(F.expr("CASE WHEN category = '1-URGENT' THEN 1 END")).cast("double").alias("p"))
    a, p = F.col("a"), F.col("p")
    made = {"spj": spj_speedup(a, p), "spj_bound": spj_speedup(a, p, True), "agg": agg_speedup(a, p, 2 * p), "agg_bound": agg_speedup(a, p, 2 * p, 3.0, True), "row_wins": row_wins(a, p)}
    return own.select(F.col("lpid").alias("pid"), "a", "p", *[c.alias(n) for n, c in made.items()])


_COST_SQL = """SELECT pid, a, p, (a + 2 * p) / (1 + p) AS spj, least((a + 2 * p) / (1 + p), 1.0::DOUBLE) AS spj_bound,
  (a + 2 * p) / (1 + p + 2 * p) AS agg, least((a + 2 * p) / (1 + p + 2 * p), (a + 2 * p) / (a + 3.0::DOUBLE + 2 * p)) AS agg_bound, a < 1 - p AS row_wins
FROM (SELECT l_partkey AS pid, CAST(1 + 3 * count(*) AS DOUBLE) AS a, CAST(count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS DOUBLE) AS p
  FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) l JOIN orders ON l_orderkey = o_orderkey GROUP BY l_partkey) v"""


def compression_p(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Key-delta rows and row-delta rows of the price batch on the select-join view."""
    keys = delta_spj_price(spark, sf_dir).agg(F.count("*").alias("key_rows"))
    return keys.crossJoin(delta_row_price(spark, sf_dir).agg(F.count("*").alias("row_rows")))


def dummy_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changed parts that no view row holds."""
    case = _named("kd_spj_price")
    on = load(spark, sf_dir, case)
    run, script = maintain(case, on)
    view = recompute(on.plan, on.bases)
    (schema, df), = [x for x in run.deltas.values() if x[0].post == ("price",) and x[0].kind == "upd"]
    return dummy_rows(schema, df, view).agg(F.count("*").alias("dummies")).crossJoin(df.agg(F.count("*").alias("rows")))


def effective_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the view's deltas that do not show final values, per kind, under the mixed batch; all zero."""
    case = _named("kd_spj_mixed")
    on = load(spark, sf_dir, case)
    run, _ = maintain(case, on)
    after = recompute(on.plan, on.bases | on.posts)
    out = None
    for schema, df in run.deltas.values():
        part = violations(schema, df, after).select(F.lit(schema.kind).alias("kind"))
        out = part if out is None else out.unionByName(part)
    kinds = spark.createDataFrame([("ins",), ("del",), ("upd",)], "kind string")
    counts = out.groupBy(F.col("kind").alias("k")).agg(F.count("*").alias("n"))
    return kinds.join(counts, F.col("kind") == F.col("k"), "left").select("kind", F.coalesce("n", F.lit(0)).alias("violations"))


def _meter(case: Case, spark: SparkSession, sf_dir: str, kept: dict) -> Callable[[], dict[str, int]]:
    """A case loaded and its stores written; the result runs and meters it, and may do so beside others. kept: relations and
    stores of the cases before, which are written once for all that share them."""
    on = load(spark, sf_dir, case, True, kept.setdefault("relations", {}))
    script = generate(on.plan, case.options, kinds_of(on.nets))
    view = (case.sql, repr(sorted(case.more.items())), case.options)
    given = kept[view] = kept.get(view) or prestates(script, on)

    def run() -> dict[str, int]:
        ex = Executor(script, on.bases, on.nets, given, on.keys, spill)
        ex.run(apply=False)
        kc, ks, ka = key_cost(script, ex)
        rc, ra = row_cost(RowDelta(on.plan, on.bases, on.nets, on.keys, given["view"]), spill)
        return {"base_rows": on.nets["part_k"].count(), "key_compute": kc.total, "key_stored": ks.total, "key_apply": ka.total, "row_compute": rc.total, "row_apply": ra.total}

    return run


def metered(case: Case, spark: SparkSession, sf_dir: str, kept: dict | None = None) -> dict[str, int]:
    """Metered accesses of both methods on one case of part changes, and the rows of its deltas."""
    return _meter(case, spark, sf_dir, {} if kept is None else kept)()


_METERED = "base_rows long, key_compute long, key_stored long, key_apply long, row_compute long, row_apply long, a double, speedup double, speedup_all double"


def _measures(m: dict[str, int]) -> tuple:
    """The counts; a: the row-delta method's accesses to compute, per changed base row; the speed-up in accesses, where reads
    of stored rows that are then written count once, and where they count besides."""
    row, key = m["row_compute"] + m["row_apply"], m["key_compute"] + m["key_apply"]
    return (*m.values(), m["row_compute"] / max(1, m["base_rows"]), row / max(1, key), row / max(1, key + m["key_stored"]))


def metered_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Metered cost of the price batch: select-join view and aggregate view, by both methods."""
    rows = [(name, *_measures(metered(_named(name), spark, sf_dir))) for name in ("kd_spj_price", "kd_agg_price")]
    return spark.createDataFrame(rows, f"view string, {_METERED}")


def metered_sweeps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Metered speed-up at every setting of the four sweeps, beside the nested-loop estimate."""
    rows, kept, begun = [], {}, []
    with ThreadPoolExecutor(4) as pool:  # loading registers views, so one at a time; metering is many small jobs
        for name, params in running.SWEEPS.items():
            begun.append((name, params, pool.submit(inheritable_thread_target(spark)(_meter(running.sweep(**params), spark, sf_dir, kept)))))
        for name, params, done in begun:
            a, p, x = estimate(params.get("f", 10), params.get("s", 20) / 100, params.get("j", 2))
            rows.append((name, *_measures(done.result()), agg_speedup(a, p, x)))
    return spark.createDataFrame(rows, f"setting string, {_METERED}, estimate double")


def _counted(label: str, value: str, agg: bool, d: int, link: str, device: str, j: int, estimate_: float | None = None) -> str:
    """The same counts in closed form. d, l, t, g: changed parts, their links, those of chosen devices, and such devices."""
    stored = "d + t + 2 * g" if agg else "0"
    apply_ = "d + t + 2 * g" if agg else "d + t"
    extra = f", {estimate_!r}::DOUBLE AS estimate" if estimate_ is not None else ""
    return f"""SELECT '{value}' AS {label}, d AS base_rows, 0::BIGINT AS key_compute, CAST({stored} AS BIGINT) AS key_stored, CAST({apply_} AS BIGINT) AS key_apply,
  d + l + 2 * l * {j - 1} AS row_compute, {"2 * g" if agg else "2 * t"} AS row_apply, (d + l + 2 * l * {j - 1}) / d::DOUBLE AS a,
  (d + l + 2 * l * {j - 1} + {"2 * g" if agg else "2 * t"}) / CAST({apply_} AS DOUBLE) AS speedup,
  (d + l + 2 * l * {j - 1} + {"2 * g" if agg else "2 * t"}) / CAST({apply_} + {stored} AS DOUBLE) AS speedup_all{extra}
FROM (SELECT (SELECT count(*) FROM part WHERE p_partkey < {d}) AS d, count(*) AS l, count(*) FILTER (WHERE chosen) AS t, count(DISTINCT did) FILTER (WHERE chosen) AS g
  FROM (SELECT DISTINCT l_orderkey AS did, l_partkey AS pid, {device} AS chosen FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_partkey < {d} AND {link}) x) y"""


_PRICE_COUNTS = " UNION ALL ".join(_counted("view", v, v == "kd_agg_price", 200, "true", "o_orderpriority = '1-URGENT'", 2) for v in ("kd_spj_price", "kd_agg_price"))
_SWEEP_COUNTS = " UNION ALL ".join(
    _counted("setting", n, True, p.get("d", 200), running.fan(p.get("f", 10)), f"o_orderkey % 100 < {p.get('s', 20)}", p.get("j", 2), agg_speedup(*estimate(p.get("f", 10), p.get("s", 20) / 100, p.get("j", 2))))
    for n, p in running.SWEEPS.items()
)


def _higher(name: str, streams: bool):
    """View and auxiliaries are defined and stored before the batch; the batch reads nothing else."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        on = load(spark, sf_dir, _named(name))
        held = higher_order.define({t: on.bases[t] for t in ("part_k", "device", "link")}, streams, spill)
        return held.maintain(on.nets).costs().select("did", F.col("cost").cast("double").alias("cost"))

    return query


def ho_streams_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows by which maintained auxiliaries differ from auxiliaries of the tables after the mixed batch; all zero."""
    on = load(spark, sf_dir, _named("kd_agg_mixed"))
    tables = {t: on.bases[t] for t in ("part_k", "device", "link")}
    kept = higher_order.define(tables, True, spill).maintain(on.nets).aux
    fresh = higher_order.build(tables | on.posts, True)
    out = None
    for name in ("by_link", "by_device", "chosen", "parts", "links"):
        a, b = getattr(kept, name), getattr(fresh, name)
        b = b.select(*[F.col(c).cast(a.schema[c].dataType) for c in a.columns])
        part = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences")).select(F.lit(name).alias("auxiliary"), "differences")
        out = part if out is None else out.unionByName(part)
    return out


def sink_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A versioned store of the aggregate view after two batches, a repeated batch and a compaction."""
    case = _named("kd_agg_mixed")
    on = load(spark, sf_dir, case)
    run, script = maintain(case, on)
    store = VersionedStore(spark, f"{shared_dir(spark)}/view", on.plan.ids)
    store.create(recompute(on.plan, on.bases))
    deltas = [(s, df) for n, (s, df) in run.deltas.items() if n.startswith("view")]
    store.commit("b1", deltas)
    store.commit("b1", deltas)
    store.compact()
    return store.read().select("did", F.col("cost").cast("double").alias("cost"))


def stream_net(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per user, the state that three micro-batches leave behind: number of events and the last one."""
    return capture.run_to_store(capture.latest_state(capture.event_stream(spark, sf_dir, 3)), ["user_id"])


def _windows(make, split: int = 3):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = capture.run_to_table(make(capture.event_stream(spark, sf_dir, split)), "complete")
        rest = [c for c in out.columns if c != "w"]
        return out.select(F.unix_micros("w.start").alias("w_start"), F.unix_micros("w.end").alias("w_end"), *rest)

    return query


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = capture.event_stream(spark, sf_dir, 2)
    twice = stream.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    return capture.run_to_table(capture.deduplicated(twice).select("event_id", "event_type"))


def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of which every fiftieth of the first third arrives with the last third: rows behind the watermark go to a side log."""
    on_time, late = capture.split_late(capture.event_stream(spark, sf_dir, 3, F.col("event_id") % 50 == 0), "ts", 86_400)
    return on_time.select("event_id", F.lit(False).alias("late"), F.lit(None).cast("string").alias("reason")).unionByName(late.select("event_id", F.lit(True).alias("late"), "reason"))


def stream_kd_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A view of customers and nations kept by micro-batches of events: a purchase adds to a balance, a view moves a customer,
    an error deletes one, a signup makes one; every batch is logged, netted and maintained by the view's script."""
    views(spark, sf_dir)
    engine = Engine(spark, shared_dir(spark))
    cust = spark.sql("SELECT c_custkey AS ckey, c_nationkey AS cnation, CAST(c_acctbal AS DECIMAL(12,2)) AS bal FROM customer")
    engine.register_table("cust", cust, ["ckey"], [(["cnation"], "nation_k")])
    engine.register_table("nation_k", spark.sql("SELECT n_nationkey AS nkey, n_name AS nname FROM nation"), ["nkey"])
    people = Scan("cust", {"ckey": "ckey", "cnation": "cnation", "bal": "bal"}, ["ckey"])
    engine.create_view("rich", Select(Join(people, Scan("nation_k", {"nkey": "nkey", "nname": "nname"}, ["nkey"]), "cnation = nkey"), "bal >= 0"))
    new_ids = cust.agg(F.max("ckey") + 1).first()[0]
    capture.maintain_stream(capture.event_stream(spark, sf_dir, 3), engine, "cust", lambda df, now: capture.customer_changes(df, now, new_ids))
    return engine.read("rich").select("ckey", F.col("bal").cast("double").alias("bal"), "nname")


def _engine(spark: SparkSession, sf_dir: str, eager: bool = False) -> Engine:
    """The running tables and the aggregate view under an engine."""
    views(spark, sf_dir)
    engine = Engine(spark, shared_dir(spark), eager)
    for t in ("part_k", "device", "link"):
        key, sql = RELATIONS[t]
        engine.register_table(t, spark.sql(sql).select(*[c for c in ("pid", "price", "did", "category", "ldid", "lpid") if c in spark.sql(sql).columns]), key, [(list(c), o) for f, c, o in FOREIGN_KEYS if f == t and o in ("part_k", "device")])
    engine.create_view("cost", running.agg(), Options(fks=FOREIGN_KEYS))
    return engine


def _logged(engine: Engine, table: str, where: str, new: dict[str, str] | None) -> DataFrame:
    """Log rows that update (new: column -> expression) or delete the rows of a table's present contents."""
    rows = engine.now(table).where(where)
    pre = F.struct(*rows.columns)
    if new is None:
        return rows.select(F.lit("D").alias("op"), pre.alias("pre"), F.lit(None).cast(rows.schema).alias("post"))
    post = F.struct(*[F.expr(new.get(c, c)).cast(rows.schema[c].dataType).alias(c) for c in rows.columns])
    return rows.select(F.lit("U").alias("op"), pre.alias("pre"), post.alias("post"))


def _chain(engine: Engine) -> None:
    """Several modifications of the same rows, by several appends: updated twice, updated and undone, inserted and deleted."""
    spark = engine.spark
    engine.log("part_k", _logged(engine, "part_k", "pid < 60", {"price": "price + 1"}))
    engine.log("part_k", _logged(engine, "part_k", "pid < 30", {"price": "price + 2"}))
    engine.log("part_k", _logged(engine, "part_k", "pid >= 30 AND pid < 60", {"price": "price - 1"}))
    engine.log("device", _logged(engine, "device", "did % 97 = 0", {"category": "CASE WHEN category = '1-URGENT' THEN '5-LOW' ELSE '1-URGENT' END"}))
    engine.log("link", _logged(engine, "link", "ldid % 101 = 0", None))
    fresh = engine.now("part_k").agg(F.max("pid") + 1).first()[0]
    added = spark.sql(f"SELECT 'I' AS op, CAST(NULL AS STRUCT<pid: BIGINT, price: DECIMAL(12,2)>) AS pre, named_struct('pid', CAST({fresh} AS BIGINT), 'price', CAST(5 AS DECIMAL(12,2))) AS post")
    engine.log("part_k", added)
    engine.log("part_k", _logged(engine, "part_k", f"pid = {fresh}", None))


def kd_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The aggregate view after a chain of modifications, netted and maintained in one batch."""
    engine = _engine(spark, sf_dir)
    _chain(engine)
    engine.maintain()
    return engine.read("cost").select("did", F.col("cost").cast("double").alias("cost"))


def kd_eager(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with every append maintained at once."""
    engine = _engine(spark, sf_dir, eager=True)
    _chain(engine)
    return engine.read("cost").select("did", F.col("cost").cast("double").alias("cost"))


def log_since(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the log of parts holds after its first append: kinds and numbers of rows, and of net changes."""
    engine = _engine(spark, sf_dir)
    _chain(engine)
    table = engine.tables["part_k"]
    late = table.log.since(1)
    net = net_changes(table.log.since(0), table.key, table.attrs)
    count = lambda df, name: df.groupBy("op").agg(F.count("*").alias("n")).select(F.lit(name).alias("kind"), "op", "n")
    return count(late, "logged").unionByName(count(net, "net"))


def op_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten costliest devices, read from the maintained view."""
    engine = _engine(spark, sf_dir)
    _chain(engine)
    engine.maintain()
    return engine.read("cost", [F.col("cost").desc_nulls_last(), "did"], 10).select("did", F.col("cost").cast("double").alias("cost"))


def _scanned(fmt: str):
    """Nations written in a format and read again as a keyed relation, joined with regions in a view whose nations move."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        views(spark, sf_dir)
        path = shared_dir(spark)
        spark.sql(RELATIONS["nation_k"][1]).write.format(fmt).options(**FORMATS[fmt]).save(path)
        nations = from_files(spark, fmt, path, "nkey INT, nname STRING, nregion INT", ["nkey"])
        bases = {"nation_k": nations, "region_k": spark.sql(RELATIONS["region_k"][1])}
        moved = nations.select("nkey", "nname", F.when(F.col("nkey") % 4 == 0, (F.col("nregion") + 1) % 5).otherwise(F.col("nregion")).alias("nregion")).where("nkey % 11 <> 5")
        nets = {"nation_k": spill(diff_snapshots(nations, moved, ["nkey"]))}
        plan = infer_keys(Join(running.scan("nation_k", "nname nregion"), running.scan("region_k", "rname"), "nregion = rkey"))
        script = generate(plan, Options(), kinds_of(nets))
        run = Executor(script, bases, nets, {"view": spill(recompute(plan, bases))}, {"nation_k": ["nkey"], "region_k": ["rkey"]}, spill).run()
        return run.stores["view"].select("nkey", "nname", "rname")

    return query


_CHAIN_SQL = """WITH p AS (SELECT p_partkey AS pid, CAST(p_retailprice AS DECIMAL(12,2)) + CASE WHEN p_partkey < 30 THEN 3 ELSE 0 END AS price FROM part),
  d AS (SELECT o_orderkey AS did, CASE WHEN o_orderkey % 97 = 0 THEN CASE WHEN o_orderpriority = '1-URGENT' THEN '5-LOW' ELSE '1-URGENT' END ELSE o_orderpriority END AS category FROM orders),
  l AS (SELECT DISTINCT l_orderkey AS ldid, l_partkey AS lpid FROM lineitem WHERE l_orderkey % 101 <> 0)
SELECT did, CAST(sum(price) AS DOUBLE) AS cost FROM p JOIN l ON pid = lpid JOIN d ON ldid = did WHERE category = '1-URGENT' GROUP BY did"""
_SCAN_SQL = """SELECT n_nationkey AS nkey, n_name AS nname, r_name AS rname FROM nation JOIN region
ON CASE WHEN n_nationkey % 4 = 0 THEN (n_regionkey + 1) % 5 ELSE n_regionkey END = r_regionkey WHERE n_nationkey % 11 <> 5"""
_LATE_SQL = """WITH m AS (SELECT max(event_id) AS last FROM events),
  b AS (SELECT event_id, ts, CASE WHEN event_id % 50 = 0 AND event_id < (last + 1) // 3 THEN 2 WHEN event_id < (last + 1) // 3 THEN 0 WHEN event_id < 2 * (last + 1) // 3 THEN 1 ELSE 2 END AS batch FROM events, m),
  w AS (SELECT k, (SELECT max(ts) FROM b WHERE batch < k) - INTERVAL 1 DAY AS mark FROM (VALUES (0), (1), (2)) v(k))
SELECT event_id, coalesce(ts < mark, false) AS late, CASE WHEN ts < mark THEN 'behind the watermark' END AS reason FROM b JOIN w ON batch = k"""
_STREAM_SQL = """WITH c AS (SELECT c_custkey AS ckey, c_nationkey AS cnation, CAST(c_acctbal AS DECIMAL(12,2)) AS bal FROM customer),
  kept AS (SELECT ckey, coalesce((SELECT arg_max(CAST(event_id % 25 AS INT), event_id) FROM events WHERE user_id = ckey AND event_type = 'view'), cnation) AS cnation,
      bal + coalesce((SELECT sum(CAST(value AS DECIMAL(12,2))) FROM events WHERE user_id = ckey AND event_type = 'purchase'), 0) AS bal
    FROM c WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = ckey AND event_type = 'error')
    UNION ALL SELECT DISTINCT user_id + (SELECT max(c_custkey) + 1 FROM customer), CAST(user_id % 25 AS INT), CAST(0 AS DECIMAL(12,2)) FROM events WHERE event_type = 'signup')
SELECT ckey, CAST(bal AS DOUBLE) AS bal, n_name AS nname FROM kept JOIN nation ON cnation = n_nationkey WHERE bal >= 0"""
_SESSION_SQL = """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
  s AS (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT epoch_us(min(ts)) AS w_start, epoch_us(max(ts) + INTERVAL 6 HOUR) AS w_end, user_id, count(*) AS n FROM s GROUP BY user_id, k"""
_PRE = "CAST(p_retailprice AS DECIMAL(12,2))"
_DAY = "CAST(date_trunc('day', ts) AS TIMESTAMP)"
_SPJ_AFTER = oracle(_named("kd_spj_price"))

_URGENT = "orders WHERE o_orderpriority = '1-URGENT'"
_LINKS = "(SELECT DISTINCT l_orderkey, l_partkey FROM lineitem)"
_KEYS_SQL = f"""SELECT path, operator, ids, n AS rows, n AS keys FROM (
  SELECT '0' AS path, 'AntiJoin' AS operator, 'pid' AS ids, (SELECT count(*) FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_partkey = p_partkey AND o_orderpriority = '1-URGENT')) AS n
  UNION ALL SELECT '0.0', 'Scan', 'pid', (SELECT count(*) FROM part)
  UNION ALL SELECT '0.1', 'Join', 'ldid,lpid,did', (SELECT count(*) FROM {_LINKS} l JOIN (SELECT * FROM {_URGENT}) o ON l_orderkey = o_orderkey)
  UNION ALL SELECT '0.1.0', 'Scan', 'ldid,lpid', (SELECT count(*) FROM {_LINKS} l)
  UNION ALL SELECT '0.1.1', 'Select', 'did', (SELECT count(*) FROM {_URGENT})
  UNION ALL SELECT '0.1.1.0', 'Scan', 'did', (SELECT count(*) FROM orders)) q"""

_KEYS = {"part_k": ("pid",), "link": ("ldid", "lpid"), "device": ("did",)}
_ABSENT = lambda a, b, t: f"(SELECT count(*) FROM {a} a WHERE NOT EXISTS (SELECT 1 FROM {b} b WHERE {' AND '.join(f'a.{c} = b.{c}' for c in _KEYS[t])}))"
_MOVED = lambda t, c: f"(SELECT count(*) FROM {t} a JOIN before_{t} b ON a.{_KEYS[t][0]} = b.{_KEYS[t][0]} WHERE a.{c} IS DISTINCT FROM b.{c})"
_SCHEMAS_SQL = oracle(_named("kd_agg_mixed")).split("\nSELECT ")[0] + "\n" + " UNION ALL ".join(
    f"SELECT '{t}' AS relation, '{kind}' AS kind, '{','.join(_KEYS[t])}' AS ids, '{post if kind != 'del' else ''}' AS post, {n} AS n"
    for t, post in (("part_k", "price"), ("link", ""), ("device", "category"))
    for kind, n in (("ins", _ABSENT(t, f"before_{t}", t)), ("del", _ABSENT(f"before_{t}", t, t)), *([("upd", _MOVED(t, post))] if post else []))
)

_STEPS_SQL = f"""WITH v AS ({_SPJ_AFTER})
SELECT step, action, target, kind, ids, n FROM (
  SELECT 0::INT AS step, 'compute' AS action, 'cache0' AS target, 'upd' AS kind, 'pid' AS ids, (SELECT count(*) FROM part WHERE p_partkey < 200) AS n
  UNION ALL SELECT 1, 'compute', 'view', 'upd', 'did', (SELECT count(DISTINCT did) FROM v WHERE pid < 200)
  UNION ALL SELECT 2, 'apply', 'cache0', '', '', (SELECT count(*) FROM v) UNION ALL SELECT 3, 'apply', 'view', '', '', (SELECT count(DISTINCT did) FROM v)) q"""

#: name -> (query, oracle or None)
SHAPED = {
    "delta_spj_price": (delta_spj_price, f"SELECT p_partkey AS pid, CAST({_PRE} AS DOUBLE) AS pre, CAST({_PRE} + 1.00 AS DOUBLE) AS post FROM part WHERE p_partkey < 200"),
    "delta_row_price": (delta_row_price, f"SELECT * FROM ({_SPJ_AFTER}) q WHERE pid < 200"),
    "net_chain": (net_chain, "SELECT p_partkey AS id, CASE k WHEN 0 THEN 'I' WHEN 3 THEN 'D' ELSE 'U' END AS op, CASE WHEN k IN (2, 3, 5) THEN v END AS pre, CASE k WHEN 0 THEN v + 1 WHEN 2 THEN v + 2 WHEN 5 THEN v + 1 WHEN 7 THEN v END AS post FROM (SELECT p_partkey, p_partkey % 8 AS k, CAST(p_size AS BIGINT) AS v FROM part) q WHERE k IN (0, 2, 3, 5, 7)"),
    "key_inference": (key_inference, _KEYS_SQL),
    "base_schemas": (base_schema_rows, _SCHEMAS_SQL),
    "script_steps": (script_steps, _STEPS_SQL),
    "minimizer_rules": (minimizer_rules, "SELECT k || r AS rule, 0::BIGINT AS differences, k = 'loose' AS reads_relation FROM (VALUES ('ins'), ('del'), ('upd'), ('loose')) a(k), (VALUES (' semi R'), (' anti R'), (' join R')) b(r) UNION ALL SELECT 'R semi ' || k, 0, k = 'loose' FROM (VALUES ('ins'), ('del'), ('upd'), ('loose')) c(k) UNION ALL SELECT 'R anti del', 0, false"),
    "cost_model": (cost_model, _COST_SQL),
    "compression_p": (compression_p, f"SELECT (SELECT count(*) FROM part WHERE p_partkey < 200) AS key_rows, (SELECT count(*) FROM ({_SPJ_AFTER}) q WHERE pid < 200) AS row_rows"),
    "dummy_rate": (dummy_rate, f"SELECT count(*) FILTER (WHERE p_partkey NOT IN (SELECT pid FROM ({_SPJ_AFTER}) q)) AS dummies, count(*) AS rows FROM part WHERE p_partkey < 200"),
    "effective_check": (effective_check, "SELECT * FROM (VALUES ('ins', 0::BIGINT), ('del', 0), ('upd', 0)) v(kind, violations)"),
    "metered_price": (metered_price, _PRICE_COUNTS),
    "metered_sweeps": (metered_sweeps, _SWEEP_COUNTS),
    "ho_fixed_agg_price": (_higher("kd_agg_price", False), oracle(_named("kd_agg_price"))),
    "ho_streams_agg_price": (_higher("kd_agg_price", True), oracle(_named("kd_agg_price"))),
    "ho_streams_agg_mixed": (_higher("kd_agg_mixed", True), oracle(_named("kd_agg_mixed"))),
    "ho_streams_upkeep": (ho_streams_upkeep, "SELECT * FROM (VALUES ('by_link', 0::BIGINT), ('by_device', 0), ('chosen', 0), ('parts', 0), ('links', 0)) v(auxiliary, differences)"),
    "op_sink_versions": (sink_versions, oracle(_named("kd_agg_mixed"))),
    "stream_net": (stream_net, "SELECT user_id, count(*) AS events, max(event_id) AS last_event FROM events GROUP BY user_id"),
    "stream_window_tumbling": (_windows(capture.tumbling), f"SELECT epoch_us({_DAY}) AS w_start, epoch_us({_DAY} + INTERVAL 1 DAY) AS w_end, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "stream_window_sliding": (_windows(capture.sliding), f"SELECT epoch_us({_DAY} - INTERVAL (k) DAY) AS w_start, epoch_us({_DAY} - INTERVAL (k) DAY + INTERVAL 2 DAY) AS w_end, event_type, count(*) AS n FROM events, (VALUES (0), (1)) o(k) GROUP BY ALL"),
    "stream_window_session": (_windows(capture.sessions), _SESSION_SQL),
    "stream_dedup": (stream_dedup, "SELECT event_id, event_type FROM events"),
    "stream_late": (stream_late, _LATE_SQL),
    "stream_kd_customer": (stream_kd_customer, _STREAM_SQL),
    "kd_chain": (kd_chain, _CHAIN_SQL),
    "kd_eager": (kd_eager, _CHAIN_SQL),
    "log_since": (log_since, "SELECT * FROM (VALUES ('logged', 'U', 60::BIGINT), ('logged', 'I', 1), ('logged', 'D', 1), ('net', 'U', 30)) v(kind, op, n)"),
    "op_topk": (op_topk, f"SELECT * FROM ({_CHAIN_SQL}) q ORDER BY cost DESC NULLS LAST, did LIMIT 10"),
    **{f"op_scan_{f}": (_scanned(f), _SCAN_SQL) for f in FORMATS},
    "script_size": (script_size, None),
}
