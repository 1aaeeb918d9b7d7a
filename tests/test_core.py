"""The maintenance engine: worked fixtures, rules under random changes, stores, costs, and queries against DuckDB."""

import os
import random

import duckdb
import pytest

from keydelta.baselines.recompute import recompute
from keydelta.baselines.row_delta import RowDelta
from keydelta.capture.log import diff_snapshots, net_changes
from keydelta.cost.model import agg_speedup, estimate, row_wins, spj_speedup
from keydelta.delta.apply import apply_all
from keydelta.delta.checks import compression, dummy_rows, violations
from keydelta.delta.model import DeltaSchema, check_schema
from keydelta.functions.exprs import columns_of, over, require_deterministic
from keydelta.plans.keys import infer_keys
from keydelta.plans.nodes import Agg, AntiJoin, GroupAgg, Join, Lateral, Project, Scan, Select, SemiJoin, UnionAll, Window, full_outer, left_outer, right_outer
from keydelta.plans.script import Executor, Options, generate
from keydelta.sources.relations import validate_key
from keydelta.sources.store import VersionedStore, shared_dir, spill

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((tuple(r) for r in df.select(*sorted(df.columns)).collect()), key=repr)


@pytest.fixture(scope="module")
def small(spark):
    part = spark.createDataFrame([(1, 10), (2, 20), (3, 30)], "pid long, price long")
    device = spark.createDataFrame([(1, "phone"), (2, "phone"), (3, "tablet")], "did long, category string")
    link = spark.createDataFrame([(1, 1), (2, 1), (1, 2), (3, 3)], "ldid long, lpid long")
    return {"part": part, "device": device, "link": link}


KEYS = {"part": ["pid"], "device": ["did"], "link": ["ldid", "lpid"]}


def scan(table, cols, key):
    return Scan(table, {c: c for c in cols.split()}, key.split())


def spj():
    parts = Join(scan("part", "pid price", "pid"), scan("link", "ldid lpid", "ldid lpid"), "pid = lpid")
    return Select(Join(parts, scan("device", "did category", "did"), "ldid = did"), "category = 'phone'")


def test_one_key_delta_row_stands_for_many_view_rows(spark, small):
    plan = infer_keys(spj())
    post = spark.createDataFrame([(1, 11), (2, 20), (3, 33)], "pid long, price long")
    nets = {"part": diff_snapshots(small["part"], post, ["pid"])}
    script = generate(plan, Options(), {"part": {"U"}})
    ex = Executor(script, small, nets, {"view": recompute(plan, small)}, KEYS)
    run = ex.run()
    (schema, delta), = run.deltas.values()
    assert schema.ids == ("pid",) and sorted(r["pid"] for r in delta.collect()) == [1, 3]
    assert "Scan" not in {type(n).__name__ for s in script.steps if s.query for n in s.query.walk()}  # no base table is read
    assert dummy_rows(schema, delta, recompute(plan, small)).count() == 1  # part 3 is in no phone
    _, plus = RowDelta(plan, small, nets, KEYS).change(plan)
    assert plus.count() == 2
    assert compression(plus, delta.where("pid = 1")) == 2.0
    assert rows(run.stores["view"]) == rows(recompute(plan, small | {"part": post}))


def test_apply_any_order_of_update_and_redundant_insert(spark):
    view = spark.createDataFrame([(1, "a"), (2, None)], "id long, v string")
    upd = (DeltaSchema("", "upd", ("id",), (), ("v",)), spark.createDataFrame([(1, None)], "id long, post__v string"))
    ins = (DeltaSchema("", "ins", ("id",), (), ("v",)), spark.createDataFrame([(1, None), (3, "n")], "id long, post__v string"))
    rem = (DeltaSchema("", "del", ("id",)), spark.createDataFrame([(2,)], "id long"))
    for ds in ([upd, ins, rem], [ins, rem, upd], [rem, upd, ins]):
        assert rows(apply_all(view, ["id"], ds)) == [(1, None), (3, "n")]


def test_null_ids_match(spark):
    view = spark.createDataFrame([(None, 1), (5, 2)], "g long, v long")
    upd = (DeltaSchema("", "upd", ("g",), (), ("v",)), spark.createDataFrame([(None, 9)], "g long, post__v long"))
    assert rows(apply_all(view, ["g"], [upd])) == [(5, 2), (None, 9)]


def test_delta_schemas_are_checked(spark):
    with pytest.raises(ValueError):
        DeltaSchema("", "ins", ("a",), ("b",), ("b",))
    with pytest.raises(ValueError):
        DeltaSchema("", "upd", ("a",))
    df = spark.createDataFrame([(1,), (1,)], "a long")
    assert check_schema(DeltaSchema("", "del", ("a",)), df).count() == 1


def test_lineitem_has_no_such_key(spark):
    with pytest.raises(ValueError, match="not a key"):
        validate_key(spark.read.parquet(f"{SF}/lineitem.parquet"), ["l_orderkey", "l_linenumber"])


def test_expressions():
    assert columns_of("a + b > 'c' OR d = 1", ["a", "b", "c", "d", "e"]) == {"a", "b", "d"}
    assert over("a = 'a' AND ab > a", {"a": "x"}) == "x = 'a' AND ab > x"
    with pytest.raises(ValueError):
        require_deterministic("rand() > 0.5")


def test_projection_keeps_keys_and_hiding_one_fails():
    assert infer_keys(Project(scan("part", "pid price", "pid"), {"price": "price"})).columns() == ["price", "pid"]
    with pytest.raises(ValueError):
        infer_keys(Project(scan("part", "pid price", "pid"), {"pid": "price"}))


def test_net_changes_cancel(spark):
    log = spark.createDataFrame([(1, "I", 1, None, (1,)), (2, "D", 1, (1,), None), (3, "U", 2, (1,), (2,)), (4, "U", 2, (2,), (1,))], "seq long, op string, id long, pre struct<v:long>, post struct<v:long>")
    assert net_changes(log, ["id"], ["v"]).count() == 0


# --- rules under random changes of all tables at once ---------------------------------------------------------


def _plans():
    r = lambda: scan("r", "a x y", "a")
    s = lambda: scan("s", "b u v", "b")
    t = lambda: scan("t", "c w z", "c")
    j = lambda: Join(r(), s(), "x = u")
    yield "select", lambda: Select(r(), "x > y OR y IS NULL")
    yield "two selects", lambda: Select(Select(r(), "x > 1"), "x < y")
    yield "theta join", lambda: Join(r(), s(), "x < u")
    yield "project over join", lambda: Project(j(), {"f": "x + v", "y": "y"})
    yield "anti over join", lambda: AntiJoin(r(), Join(s(), t(), "v = w"), "x = u")
    yield "join over anti", lambda: Join(AntiJoin(r(), t(), "y = z"), s(), "x = u")
    yield "semi", lambda: SemiJoin(r(), Select(s(), "v > 1"), "x = u")
    yield "union", lambda: UnionAll([Project(r(), {"a": "a", "m": "x"}), Project(s(), {"b": "b", "m": "v"})])
    yield "sum and count", lambda: GroupAgg(j(), ["y"], [Agg("total", "sum", "v"), Agg("n", "count", "v"), Agg("k", "count_all")])
    yield "max", lambda: GroupAgg(j(), ["y"], [Agg("top", "max", "v")])
    yield "having over sum", lambda: Select(GroupAgg(j(), ["u"], [Agg("total", "sum", "y")]), "total > 2")
    yield "sum over sum", lambda: GroupAgg(GroupAgg(j(), ["y", "u"], [Agg("s1", "sum", "v")]), ["s1"], [Agg("n", "count_all")])
    yield "join over sum", lambda: Join(GroupAgg(r(), ["x"], [Agg("total", "sum", "y")]), s(), "total = u")
    yield "outer", lambda: left_outer(r(), s(), "x = u", {"b": "BIGINT", "u": "BIGINT", "v": "BIGINT"})
    yield "window", lambda: Window(r(), ["x"], "y, a", {"place": "row_number()"})
    yield "select over window", lambda: Select(Window(r(), ["x"], "y, a", {"place": "row_number()"}), "place = 1 AND y > 0")
    yield "join over window", lambda: Join(Window(r(), ["x"], "y, a", {"place": "row_number()"}), s(), "place = u")
    yield "window over join", lambda: Window(j(), ["y"], "v, a, b", {"place": "row_number()"})
    yield "sum over window", lambda: GroupAgg(Window(r(), ["x"], "y, a", {"place": "row_number()"}), ["place"], [Agg("total", "sum", "y")])
    yield "two groupings", lambda: Join(GroupAgg(r(), ["x"], [Agg("t1", "sum", "y")]), GroupAgg(s(), ["u"], [Agg("t2", "sum", "v")]), "x = u AND t1 >= t2")
    yield "two distincts", lambda: Join(GroupAgg(r(), ["x"], []), GroupAgg(s(), ["u"], []), "x = u")
    yield "full outer", lambda: full_outer(r(), s(), "x = u", {"a": "BIGINT", "x": "BIGINT", "y": "BIGINT"}, {"b": "BIGINT", "u": "BIGINT", "v": "BIGINT"})
    yield "right outer", lambda: right_outer(r(), s(), "x = u", {"a": "BIGINT", "x": "BIGINT", "y": "BIGINT"})
    yield "sum over union", lambda: GroupAgg(UnionAll([Project(r(), {"a": "a", "m": "x", "v": "y"}), Project(s(), {"b": "b", "m": "u", "v": "v"})]), ["m"], [Agg("total", "sum", "v")])
    yield "anti over sum", lambda: AntiJoin(r(), GroupAgg(s(), ["u"], [Agg("t2", "sum", "v")]), "x = u AND t2 > y")
    yield "count over anti", lambda: GroupAgg(AntiJoin(r(), s(), "x = u"), ["y"], [Agg("n", "count_all"), Agg("total", "sum", "x")])
    yield "table function", lambda: Select(Lateral(r(), "explode_numbers(y)", "place", ["value"]), "value <> x")
    yield "sum over scan", lambda: GroupAgg(r(), ["x"], [Agg("total", "sum", "y"), Agg("n", "count_all")])
    yield "global over join", lambda: GroupAgg(j(), [], [Agg("total", "sum", "v"), Agg("k", "count_all")])
    yield "global", lambda: GroupAgg(r(), [], [Agg("total", "sum", "y"), Agg("k", "count_all")])


SEEDS = int(os.environ.get("RULE_SEEDS", "1"))  # runs of two random databases and batches per plan; RULE_SEEDS=12 for a long run


def _local(df):
    """The frame's rows as literals, so that small plans need no files and few jobs."""
    types = [(f.name, f.dataType.simpleString()) for f in df.schema.fields]
    lit = lambda v, t: f"CAST({'NULL' if v is None else repr(v)} AS {t})"
    data = [f"({', '.join(lit(v, t) for v, (_, t) in zip(r, types, strict=True))})" for r in df.collect()]
    names = ", ".join(f"`{n}`" for n, _ in types)
    none = ", ".join(f"CAST(NULL AS {t}) AS `{n}`" for n, t in types)
    return df.sparkSession.sql(f"SELECT * FROM VALUES {', '.join(data)} AS t({names})" if data else f"SELECT {none} WHERE false")


def _random_batch(spark, rnd, cols, keys, worlds=2):
    """(bases, posts, nets) of several small databases side by side, of values of their own, so that equalities stay within
    one: rows deleted, updated in any attributes, and inserted, with nulls, in all tables at once."""
    old, new = {n: {} for n in cols}, {n: {} for n in cols}
    for w in range(worlds):
        val = lambda: None if rnd.random() < 0.2 else 4 * w + rnd.randint(0, 3)
        for n in cols:
            here = {100 * w + k: (val(), val()) for k in rnd.sample(range(9), 6)}
            kept = {k: v for k, v in here.items() if rnd.random() > 0.25}
            old[n] |= here
            new[n] |= {k: (val() if rnd.random() < 0.4 else v[0], val() if rnd.random() < 0.4 else v[1]) for k, v in kept.items()}
            new[n] |= {100 * w + k: (val(), val()) for k in range(20, 20 + rnd.randint(0, 3))}
    frame = lambda d, n: _local(spark.createDataFrame([(k, *v) for k, v in d[n].items()], cols[n]))
    bases, posts = {n: frame(old, n) for n in cols}, {n: frame(new, n) for n in cols}
    return bases, posts, {n: _local(diff_snapshots(bases[n], posts[n], keys[n])) for n in cols}


@pytest.fixture(scope="module")
def batches(spark):
    """Several databases with a batch each, shared by all plans; settings that suit a few rows."""
    from pyspark.sql import functions as F

    class Numbers:
        def eval(self, n: int):
            for k in range(min(n or 0, 3)):
                yield k, n - k

    spark.udtf.register("explode_numbers", F.udtf(Numbers, returnType="place: int, value: bigint"))
    quick = {"spark.sql.shuffle.partitions": "1", "spark.sql.adaptive.enabled": "false", "spark.sql.codegen.wholeStage": "false", "spark.sql.codegen.factoryMode": "NO_CODEGEN"}
    before = {k: spark.conf.get(k) for k in quick}
    for k, v in quick.items():
        spark.conf.set(k, v)
    cols = {"r": "a long, x long, y long", "s": "b long, u long, v long", "t": "c long, w long, z long"}
    keys = {"r": ["a"], "s": ["b"], "t": ["c"]}
    yield keys, [_random_batch(spark, random.Random(seed), cols, keys) for seed in range(SEEDS)]
    for k, v in before.items():
        spark.conf.set(k, v)


OPTIONS = (Options(), Options(minimize=False, keep_pre=False), Options(cache="never"), Options(schemas="coarse"))


@pytest.mark.parametrize("name,make", list(_plans()), ids=[n for n, _ in _plans()])
def test_rules(spark, batches, name, make):
    keys, given_batches = batches
    for seed, (bases, posts, nets) in enumerate(given_batches):
        want = rows(recompute(infer_keys(make()), posts))
        options = OPTIONS[seed % len(OPTIONS)]
        plan = infer_keys(make())
        script = generate(plan, options)
        given = {script.stored[id(n)]: _local(recompute(n, bases)) for n in plan.walk() if id(n) in script.stored}
        run = Executor(script, bases, nets, given, keys, _local).run()
        assert rows(run.stores["view"]) == want, (seed, options)
        after = recompute(plan, posts)
        if seed == 0 and not isinstance(plan, UnionAll):
            assert all(violations(s, df, after).isEmpty() for n, (s, df) in run.deltas.items() if n.startswith("view")), (seed, options)
        plan = infer_keys(make())
        view = _local(recompute(plan, bases))
        assert rows(RowDelta(plan, bases, nets, keys, view).maintained(view)) == want, seed


def test_minimisation_removes_operators_and_reads():
    from keydelta.workloads.shaped import sizes

    for view, before, after, reads_before, reads_after, _ in sizes():
        assert after <= before and reads_after <= reads_before, view
    smaller = [v for v, b, a, rb, ra, _ in sizes() if a < b and ra < rb]
    assert {"kd_spj_mixed", "kd_agg_mixed", "kd_having", "kd_minmax", "kd_outer", "kd_count", "kd_antijoin_right", "kd_agg_relink", "op_turns"} <= set(smaller)


def test_store_batches_replay_and_compaction(spark):
    store = VersionedStore(spark, f"{shared_dir(spark)}/s", ["id"])
    store.create(spark.createDataFrame([(i, 0) for i in range(5)], "id long, v long"))
    upd = DeltaSchema("", "upd", ("id",), (), ("v",))
    for b in range(4):
        store.commit(f"b{b}", [(upd, spark.createDataFrame([(b, b + 10)], "id long, post__v long"))])
    store.commit("b1", [(upd, spark.createDataFrame([(1, 99)], "id long, post__v long"))])  # came again: ignored
    want = [(0, 10), (1, 11), (2, 12), (3, 13), (4, 0)]
    assert rows(store.read()) == want and rows(store.read(1)) == [(0, 10), *[(i, 0) for i in range(1, 5)]]
    store.compact()
    assert rows(store.read()) == want


def test_cost_model():
    assert spj_speedup(91, 6) == pytest.approx(103 / 7) and spj_speedup(91, 6, True) == 1.0
    assert row_wins(0.1, 0.2) and not row_wins(5, 0.2)
    s = [agg_speedup(*estimate(10, x / 100, 2)) for x in (6, 12, 25, 50, 100)]
    j = [agg_speedup(*estimate(10, 1.0, x)) for x in (2, 3, 4, 5, 6)]
    assert s == sorted(s, reverse=True) and j == sorted(j) and min(s + j) > 1


def test_metered_costs_move_as_reported(spark):
    from keydelta.workloads.running import sweep
    from keydelta.workloads.shaped import metered

    ratio = lambda **kw: (lambda m: (m["row_compute"] + m["row_apply"]) / (m["key_compute"] + m["key_apply"]))(metered(sweep(**kw), spark, SF))
    whole = ratio(s=100)
    assert ratio(s=6) > whole > 1
    assert whole < ratio(s=100, j=4)


def test_worked_examples_of_applying_deltas(spark):
    """One update row for several view rows, an insertion of a row that is there, a deletion by part of the key, and a set of all."""
    view = spark.sql("SELECT * FROM VALUES (1, 1, 10), (2, 1, 10), (1, 2, 20) AS v(did, pid, price)")
    frame = spark.sql
    upd = (DeltaSchema("v", "upd", ("pid",), ("price",), ("price",)), frame("SELECT 1 AS pid, 10 AS pre__price, 11 AS post__price"))
    ins = (DeltaSchema("v", "ins", ("did", "pid"), (), ("price",)), frame("SELECT * FROM VALUES (1, 2, 20), (3, 1, 11) AS d(did, pid, post__price)"))
    gone = (DeltaSchema("v", "del", ("did",)), frame("SELECT 2 AS did"))
    assert rows(apply_all(view, ["did", "pid"], [upd])) == [(1, 1, 11), (1, 2, 20), (2, 1, 11)]
    assert rows(apply_all(view, ["did", "pid"], [ins])) == [(1, 1, 10), (1, 2, 20), (2, 1, 10), (3, 1, 11)]
    assert rows(apply_all(view, ["did", "pid"], [gone])) == [(1, 1, 10), (1, 2, 20)]
    assert rows(apply_all(view, ["did", "pid"], [upd, ins, gone])) == [(1, 1, 11), (1, 2, 20), (3, 1, 11)]


def test_versions_resolve_updates_by_attribute(spark):
    """Updates that name other ids and overlapping attributes, deletions and insertions in alternating batches: reading all
    versions together equals applying them one by one."""
    rnd = random.Random(4)
    base = _local(spark.createDataFrame([(a, b, 0, 0, 0) for a in range(4) for b in range(4)], "a long, b long, x long, y long, z long"))
    store = VersionedStore(spark, f"{shared_dir(spark)}/v", ["a", "b"], depth=5)
    store.create(base)
    plain = base
    for k in range(1, 9):
        kind = rnd.choice(["upd", "upd", "upd", "del", "ins"])
        ids = ("a", "b") if kind == "ins" else rnd.choice([("a",), ("b",), ("a", "b")])
        post = ("x", "y", "z") if kind == "ins" else rnd.choice([("x", "y"), ("y", "z"), ("z",)]) if kind == "upd" else ()
        keys = [tuple(rnd.randrange(4) for _ in ids)]
        df = _local(spark.createDataFrame([(*i, *[10 * k + n for n in range(len(post))]) for i in keys], ", ".join([f"{c} long" for c in ids] + [f"post__{c} long" for c in post])))
        delta = (DeltaSchema("", kind, ids, (), post), df)
        assert store.commit(f"b{k}", [delta]) == store.commit(f"b{k}", [delta])
        plain = _local(apply_all(plain, ["a", "b"], [delta]))
        assert rows(store.read()) == rows(plain), k


def test_engine_resumes_a_broken_batch(spark, small):
    """A batch that was broken off after the view's commit is run again as a whole and changes nothing twice."""
    from keydelta.engine import Engine

    engine = Engine(spark, shared_dir(spark))
    for t, df in small.items():
        engine.register_table(t, df, KEYS[t])
    plan = GroupAgg(spj(), ["did"], [Agg("cost", "sum", "price")])
    engine.create_view("cost", plan)
    assert "compute view" in engine.explain_script("cost")
    change = spark.sql("SELECT 'U' AS op, named_struct('pid', 1L, 'price', 10L) AS pre, named_struct('pid', 1L, 'price', 15L) AS post")
    engine.log("part", change, "once")
    engine.log("part", change, "once")
    kept, engine.tables["part"].store.commit = engine.tables["part"].store.commit, lambda *a: (_ for _ in ()).throw(OSError("lost"))
    with pytest.raises(OSError):
        engine.maintain()
    engine.tables["part"].store.commit = kept
    engine.maintain()
    assert rows(engine.read("cost").select("cost", "did")) == [(15, 2), (35, 1)]
    assert engine.maintain() == {} and set(engine.seconds) >= {"capture", "compute", "apply_view", "apply_cache"}
    engine.drop_view("cost")


def test_foreign_keys_and_caches():
    from keydelta.plans.keys import many_to_many
    from keydelta.workloads import running, social

    assert not many_to_many(infer_keys(running.spj()))
    assert many_to_many(infer_keys(social._s1())) and not many_to_many(infer_keys(social._s2()))
    assert "cache0" in generate(social._s2(), Options()).stored.values() and "cache0" not in generate(social._s1(), Options()).stored.values()


QUERIES = [
    "kd_spj_price", "kd_window_select", "kd_join_two_aggs", "op_outer_full", "op_udaf", "op_udtf", "kd_chain", "stream_late", "stream_net", "ho_streams_upkeep", "metered_price", "kd_agg_mixed", "row_agg_mixed", "kd_antijoin_right", "kd_outer", "social_q7", "net_chain", "script_steps", "minimizer_rules",
]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return c


@pytest.mark.parametrize("name", QUERIES)
def test_query_equals_its_oracle(spark, duck, name):
    from keydelta.queries import ORACLES, QUERIES as registered

    got = registered[name](spark, SF)
    cols = sorted(got.columns)
    want = duck.sql(f"SELECT {', '.join(cols)} FROM ({ORACLES[name]}) q").fetchall()
    plain = lambda r: tuple(round(x, 6) if isinstance(x, float) else x for x in r)
    assert sorted(map(plain, map(tuple, got.select(*cols).collect())), key=repr) == sorted(map(plain, want), key=repr)


@pytest.mark.parametrize("name", ["kd_agg_price_dummy", "kd_spj_price_dummy", "row_agg_price_dummy", "row_spj_price_dummy"])
def test_dummy_batch_runs_without_nested_loops(spark, duck, name, monkeypatch):
    from keydelta.workloads import runner

    seen, diff = [], runner.diff_snapshots
    monkeypatch.setattr(runner, "diff_snapshots", lambda old, new, key: seen.append(new) or diff(old, new, key))
    test_query_equals_its_oracle(spark, duck, name)
    assert seen and all("NestedLoop" not in df._jdf.queryExecution().executedPlan().toString() for df in seen)


def test_two_hops_meet_by_city_and_only_touched_columns_make_deltas():
    from keydelta.workloads import social

    def holds(n, table):
        return any(isinstance(x, Scan) and x.table == table for x in n.walk())

    plan = infer_keys(social._s1())
    hops = [n for n in plan.walk() if isinstance(n, Join) and holds(n.left, "follows") and holds(n.right, "follows")]
    assert hops and all("city = b_city" in n.condition for n in hops)
    steps = lambda kinds: [s for s in generate(infer_keys(social._s1()), Options(), {"person": kinds}).steps if s.action == "compute"]
    assert len(steps({"U", "U:tweetsnum", "U:favornum"})) == 1 < len(steps({"U"}))


@pytest.mark.parametrize("name", ["social_s1", "social_s1_auto", "social_s1_nocache"])
def test_two_hop_queries(spark, duck, name):
    test_query_equals_its_oracle(spark, duck, name)


def test_settings_of_a_sweep_share_relations_and_stores(spark):
    from keydelta.workloads.running import sweep
    from keydelta.workloads.shaped import metered

    kept = {}
    first = metered(sweep(d=50), spark, SF, kept)
    relations, stores = dict(kept["relations"]), len(kept)
    assert metered(sweep(d=100), spark, SF, kept) == metered(sweep(d=100), spark, SF) != first
    assert len(kept) == stores and all(kept["relations"][k] is v for k, v in relations.items())


TABLED = ["cost_model", "script_size", "minimizer_rules", "script_steps", "base_schemas", "key_inference", "net_chain"]


@pytest.mark.parametrize("name", TABLED)
def test_query_reads_a_given_table(spark, duck, name):
    from keydelta.queries import ORACLES

    if name in ORACLES:
        assert registered_query(name)(spark, SF).inputFiles()
        test_query_equals_its_oracle(spark, duck, name)
    else:  # its rows are sizes and counts: what the tables hold
        got = {r["view"]: r for r in registered_query(name)(spark, SF).collect()}
        (kinds,), = duck.sql("SELECT count(*) FROM orders").fetchall()
        assert got["kd_count"]["rows_before"] == 9 * kinds and got["kd_count"]["rows_after"] == 0


def registered_query(name):
    from keydelta.queries import QUERIES as registered

    return registered[name]


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0


