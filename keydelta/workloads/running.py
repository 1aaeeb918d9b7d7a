"""The running views (parts of devices of a category, and their cost per device), operator views, and sweeps."""

from __future__ import annotations

from dataclasses import replace

from keydelta.plans.nodes import Agg, AntiJoin, GroupAgg, Join, Lateral, Project, Scan, Select, SemiJoin, UnionAll, Window, average, except_, full_outer, intersect, left_outer, right_outer
from keydelta.plans.script import Options
from keydelta.sources.relations import RELATIONS
from keydelta.workloads.runner import Case


def scan(table: str, cols: str, key: list[str] | None = None, prefix: str = "") -> Scan:
    """Columns of a relation, its key included; ``prefix`` renames all (for a second use of one table)."""
    keys = key or RELATIONS[table][0]
    names = list(dict.fromkeys([*keys, *cols.split()]))
    return Scan(table, {prefix + c: c for c in names}, [prefix + c for c in keys])


def spj(category: str = "category = '1-URGENT'"):
    parts = Join(scan("part_k", "price"), scan("link", ""), "pid = lpid")
    return Select(Join(parts, scan("device", "category"), "ldid = did"), category)


SPJ_SQL = "SELECT did, pid, price FROM part_k JOIN link ON pid = lpid JOIN device ON ldid = did WHERE category = '1-URGENT'"
SPJ_SHOW = {"did": "did", "pid": "pid", "price": "CAST(price AS DOUBLE)"}


def agg():
    return GroupAgg(spj(), ["did"], [Agg("cost", "sum", "price")])


AGG_SQL = f"SELECT did, sum(price) AS cost FROM ({SPJ_SQL}) s GROUP BY did"
AGG_SHOW = {"did": "did", "cost": "CAST(cost AS DOUBLE)"}

CASES: dict[str, Case] = {}
for _mix in ("price", "price_dummy", "category", "insert", "delete", "dangling", "mixed", "null", "empty"):
    for _method, _name in (("key", "kd"), ("row", "row"), ("recompute", "recompute")):
        if _method == "recompute" and _mix not in ("price", "mixed"):
            continue
        CASES[f"{_name}_spj_{_mix}"] = Case(spj, SPJ_SQL, _mix, SPJ_SHOW, method=_method)
        CASES[f"{_name}_agg_{_mix}"] = Case(agg, AGG_SQL, _mix, AGG_SHOW, method=_method)

# a link that moves: the view joins devices with customers, and devices change theirs


def _linked_spj():
    parts = Join(scan("part_k", "price"), scan("link", ""), "pid = lpid")
    devices = Join(Select(scan("device", "category cust"), "category = '1-URGENT'"), scan("cust", "segment"), "cust = ckey")
    return Join(parts, devices, "ldid = did")


def _linked_agg():
    return GroupAgg(_linked_spj(), ["segment"], [Agg("cost", "sum", "price")])


_LINKED_SQL = "SELECT did, pid, price, ckey, segment FROM part_k JOIN link ON pid = lpid JOIN device ON ldid = did JOIN cust ON cust = ckey WHERE category = '1-URGENT'"
for _method, _name in (("key", "kd"), ("row", "row")):
    CASES[f"{_name}_spj_relink"] = Case(_linked_spj, _LINKED_SQL, "relink", SPJ_SHOW | {"ckey": "ckey", "segment": "segment"}, method=_method)
    CASES[f"{_name}_agg_relink"] = Case(_linked_agg, f"SELECT segment, sum(price) AS cost FROM ({_LINKED_SQL}) s GROUP BY segment", "relink", {"segment": "segment", "cost": "CAST(cost AS DOUBLE)"}, method=_method)

# ablations of the key-delta method
for _name, _opt in {
    "nocache": Options(cache="never"), "nominimize": Options(minimize=False), "coarse": Options(schemas="coarse"),
    "nopre": Options(keep_pre=False), "general": Options(agg_rules="general"),
}.items():
    CASES[f"kd_agg_mixed_{_name}"] = Case(agg, AGG_SQL, "mixed", AGG_SHOW, options=_opt)

_DEV = "did category cust status"


def _case(name: str, plan, sql: str, show: dict[str, str], mix: str = "mixed", **kw) -> None:
    CASES[name] = Case(plan, sql, mix, show, **kw)


_PID = {"pid": "pid", "price": "CAST(price AS DOUBLE)"}
_case("kd_select_theta", lambda: Select(scan("part_k", "price size"), "price > 1000.00 OR size < 10"), "SELECT pid, price FROM part_k WHERE price > 1000.00 OR size < 10", _PID)
_case("kd_project_fn", lambda: Project(scan("part_k", "price size"), {"pid": "pid", "price": "price * 2", "big": "CASE WHEN price > 1000 THEN 'y' ELSE 'n' END"}),
      "SELECT pid, price * 2 AS price, CASE WHEN price > 1000 THEN 'y' ELSE 'n' END AS big FROM part_k", _PID | {"big": "big"})
_case("op_project_cross_fn", lambda: Project(Join(spj(), scan("part_k", "size", prefix="q_"), "lpid = q_pid"), {"did": "did", "pid": "pid", "v": "price * q_size"}),
      f"SELECT s.did, s.pid, s.price * p.size AS v FROM ({SPJ_SQL}) s JOIN part_k p ON s.pid = p.pid", {"did": "did", "pid": "pid", "v": "CAST(v AS DOUBLE)"})
_case("kd_join_theta", lambda: Join(scan("supp", "snation sbal"), scan("cust", "cnation bal"), "snation = cnation AND sbal > bal + 9000"),
      "SELECT skey, ckey FROM supp JOIN cust ON snation = cnation AND sbal > bal + 9000", {"skey": "skey", "ckey": "ckey"}, "accounts")
_case("kd_cross", lambda: Join(scan("region_k", "rname"), Select(scan("supp", "sbal"), "sbal > 5000"), None), "SELECT rkey, skey, sbal FROM region_k CROSS JOIN supp WHERE sbal > 5000",
      {"rkey": "rkey", "skey": "skey", "sbal": "CAST(sbal AS DOUBLE)"}, "accounts")
_case("kd_antijoin_left", lambda: AntiJoin(scan("device", _DEV), scan("link", ""), "did = ldid"), "SELECT did, category FROM device WHERE NOT EXISTS (SELECT 1 FROM link WHERE ldid = did)", {"did": "did", "category": "category"})
_case("kd_antijoin_right", lambda: AntiJoin(scan("part_k", "price"), Join(scan("link", ""), Select(scan("device", "category"), "category = '1-URGENT'"), "ldid = did"), "pid = lpid"),
      "SELECT pid, price FROM part_k WHERE NOT EXISTS (SELECT 1 FROM link JOIN device ON ldid = did WHERE lpid = pid AND category = '1-URGENT')", _PID)
_case("kd_semijoin", lambda: SemiJoin(scan("part_k", "price"), Join(scan("link", ""), Select(scan("device", "category"), "category = '1-URGENT'"), "ldid = did"), "pid = lpid"),
      "SELECT pid, price FROM part_k WHERE EXISTS (SELECT 1 FROM link JOIN device ON ldid = did WHERE lpid = pid AND category = '1-URGENT')", _PID)
_case("kd_antijoin_theta", lambda: AntiJoin(scan("cust", "cnation bal"), scan("supp", "snation sbal"), "cnation = snation AND bal < sbal"),
      "SELECT ckey FROM cust WHERE NOT EXISTS (SELECT 1 FROM supp WHERE cnation = snation AND bal < sbal)", {"ckey": "ckey"}, "accounts")
_case("kd_difference", lambda: except_(scan("cust", "cnation"), scan("supp", "snation"), {"cnation": "snation"}), "SELECT cnation FROM cust EXCEPT SELECT snation FROM supp", {"nation": "cnation"}, "accounts")
_case("op_intersect", lambda: intersect(scan("cust", "cnation"), scan("supp", "snation"), {"cnation": "snation"}), "SELECT cnation FROM cust INTERSECT SELECT snation FROM supp", {"nation": "cnation"}, "accounts")
_BOTH = lambda: UnionAll([Project(scan("cust", "cnation"), {"ckey": "ckey", "nation": "cnation"}), Project(scan("supp", "snation"), {"skey": "skey", "nation": "snation"})])
_case("kd_union_all", _BOTH, "SELECT ckey, NULL AS skey, cnation AS nation FROM cust UNION ALL SELECT NULL, skey, snation FROM supp",
      {"ckey": "ckey", "skey": "skey", "nation": "nation"}, "accounts")
_case("op_union", lambda: GroupAgg(_BOTH(), ["nation"], []), "SELECT cnation AS nation FROM cust UNION SELECT snation FROM supp", {"nation": "nation"}, "accounts")
_case("kd_distinct", lambda: GroupAgg(scan("device", "category status"), ["category", "status"], []),
      "SELECT DISTINCT category, status FROM device", {"category": "category", "status": "status"})
_case("kd_avg", lambda: average(spj(), ["did"], "mean", "price"), f"SELECT did, CAST(sum(price) AS DOUBLE) / count(price) AS mean FROM ({SPJ_SQL}) s GROUP BY did", {"did": "did", "mean": "mean"})
_case("kd_count", lambda: GroupAgg(scan("device", "category cust"), ["category"], [Agg("n", "count_all"), Agg("m", "count", "category")]), "SELECT category, count(*) AS n, count(category) AS m FROM device GROUP BY category",
      {"category": "category", "n": "n", "m": "m"}, "null")
_case("kd_minmax", lambda: GroupAgg(spj(), ["did"], [Agg("lo", "min", "price"), Agg("hi", "max", "price")]), f"SELECT did, min(price) AS lo, max(price) AS hi FROM ({SPJ_SQL}) s GROUP BY did",
      {"did": "did", "lo": "CAST(lo AS DOUBLE)", "hi": "CAST(hi AS DOUBLE)"})
_case("kd_having", lambda: Select(agg(), "cost > 4000"), f"SELECT * FROM ({AGG_SQL}) a WHERE cost > 4000", AGG_SHOW)
_case("kd_nested_agg", lambda: GroupAgg(GroupAgg(scan("link", ""), ["ldid"], [Agg("n", "count_all")]), ["n"], [Agg("devices", "count_all")]),
      "SELECT n, count(*) AS devices FROM (SELECT ldid, count(*) AS n FROM link GROUP BY ldid) x GROUP BY n", {"n": "n", "devices": "devices"})
_case("kd_outer", lambda: left_outer(scan("device", "category"), scan("link", ""), "did = ldid", {"ldid": "BIGINT", "lpid": "BIGINT"}), "SELECT did, category, lpid FROM device LEFT JOIN link ON did = ldid",
      {"did": "did", "category": "category", "lpid": "lpid"})
_case("kd_selfjoin_alias", lambda: Select(Join(scan("supp", "snation sbal"), scan("supp", "snation sbal", prefix="b_"), "snation = b_snation AND skey < b_skey"), "sbal < b_sbal"),
      "SELECT a.skey, b.skey AS b_skey FROM supp a JOIN supp b ON a.snation = b.snation AND a.skey < b.skey WHERE a.sbal < b.sbal", {"skey": "skey", "b_skey": "b_skey"}, "accounts")

# surrounding operators, each a view under changes
_case("op_filter_in", lambda: Select(scan("device", "category"), "category IN ('1-URGENT', '2-HIGH')"), "SELECT did FROM device WHERE category IN ('1-URGENT', '2-HIGH')", {"did": "did"})
_case("op_filter_like", lambda: Select(scan("part_k", "price ptype"), "ptype LIKE '%N%' AND price BETWEEN 900 AND 1500"), "SELECT pid FROM part_k WHERE ptype LIKE '%N%' AND price BETWEEN 900 AND 1500", {"pid": "pid"})
_case("op_filter_null", lambda: Select(scan("part_k", "price"), "price IS NULL OR NOT price > 1000"), "SELECT pid, price FROM part_k WHERE price IS NULL OR NOT price > 1000", _PID, "null")
for _h in ("broadcast", "merge", "shuffle_hash"):
    _case(f"op_join_{_h}", lambda h=_h: Join(scan("cust", "cnation bal"), scan("nation_k", "nname"), "cnation = nkey", h), "SELECT ckey, nname FROM cust JOIN nation_k ON cnation = nkey", {"ckey": "ckey", "nname": "nname"}, "accounts")
_case("op_join_interval", lambda: Join(scan("device", "cust odate"), scan("post", "author posted_at"), "cust = author AND odate > posted_at AND datediff(odate, posted_at) <= 30"),
      "SELECT did, mid FROM device JOIN post ON cust = author AND odate > posted_at AND datediff('day', posted_at, odate) <= 30", {"did": "did", "mid": "mid"})
_case("op_agg_sum_count_avg", lambda: average(scan("cust", "segment bal"), ["segment"], "mean", "bal", [Agg("total", "sum", "bal"), Agg("n", "count_all")]),
      "SELECT segment, sum(bal) AS total, count(*) AS n, CAST(sum(bal) AS DOUBLE) / count(bal) AS mean FROM cust GROUP BY segment", {"segment": "segment", "total": "CAST(total AS DOUBLE)", "n": "n", "mean": "mean"}, "accounts")
_case("op_agg_distinct", lambda: GroupAgg(scan("cust", "segment cnation"), ["segment"], [Agg("nations", "count_distinct", "cnation")]), "SELECT segment, count(DISTINCT cnation) AS nations FROM cust GROUP BY segment", {"segment": "segment", "nations": "nations"}, "accounts")
_case("op_agg_stddev", lambda: Project(GroupAgg(scan("cust", "segment bal"), ["segment"], [Agg("s", "sum", "bal"), Agg("q", "sum", "bal * bal"), Agg("c", "count", "bal")]),
      {"segment": "segment", "var": "(CAST(q AS DOUBLE) - CAST(s AS DOUBLE) * CAST(s AS DOUBLE) / c) / (c - 1)"}),
      "SELECT segment, (CAST(sum(bal * bal) AS DOUBLE) - CAST(sum(bal) AS DOUBLE) * CAST(sum(bal) AS DOUBLE) / count(bal)) / (count(bal) - 1) AS var FROM cust GROUP BY segment", {"segment": "segment", "var": "round(var, 2)"}, "accounts")
_case("op_agg_global", lambda: GroupAgg(scan("part_k", "price"), [], [Agg("total", "sum", "price"), Agg("n", "count_all")]), "SELECT sum(price) AS total, count(*) AS n FROM part_k", {"total": "CAST(total AS DOUBLE)", "n": "n"})
_ROLL = lambda: UnionAll([
    Project(GroupAgg(scan("cust", "segment cnation bal"), ["segment", "cnation"], [Agg("total", "sum", "bal")]), {"segment": "segment", "cnation": "cnation", "total": "total"}),
    Project(GroupAgg(scan("cust", "segment bal"), ["segment"], [Agg("total", "sum", "bal")]), {"segment": "segment", "total": "total"}),
    Project(GroupAgg(Project(scan("cust", "bal"), {"ckey": "ckey", "bal": "bal", "every": "0"}), ["every"], [Agg("total", "sum", "bal")]), {"every": "every", "total": "total"}),
])
_case("op_rollup", _ROLL, "SELECT segment, cnation, sum(bal) AS total FROM cust GROUP BY ROLLUP (segment, cnation)", {"segment": "segment", "cnation": "cnation", "total": "CAST(total AS DOUBLE)"}, "accounts")
_case("op_grouping_sets", lambda: UnionAll(_ROLL().branches[:2]), "SELECT segment, cnation, sum(bal) AS total FROM cust GROUP BY GROUPING SETS ((segment, cnation), (segment))", {"segment": "segment", "cnation": "cnation", "total": "CAST(total AS DOUBLE)"}, "accounts")
_case("op_cube", lambda: UnionAll([*_ROLL().branches, Project(GroupAgg(scan("cust", "cnation bal"), ["cnation"], [Agg("total", "sum", "bal")]), {"cnation": "cnation", "total": "total"})]),
      "SELECT segment, cnation, sum(bal) AS total FROM cust GROUP BY CUBE (segment, cnation)", {"segment": "segment", "cnation": "cnation", "total": "CAST(total AS DOUBLE)"}, "accounts")
_case("op_window_rank", lambda: Window(scan("part_k", "brand price"), ["brand"], "price DESC, pid", {"place": "row_number()"}), "SELECT pid, row_number() OVER (PARTITION BY brand ORDER BY price DESC, pid) AS place FROM part_k", {"pid": "pid", "place": "CAST(place AS INT)"})
_case("op_window_lag", lambda: Window(scan("event_k", "user_id value"), ["user_id"], "event_id", {"before": "lag(value)"}), "SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY event_id) AS before FROM event_k", {"event_id": "event_id", "before": "CAST(before AS DOUBLE)"}, "events")
_case("op_window_frame", lambda: Window(scan("event_k", "user_id value"), ["user_id"], "event_id", {"moving": "sum(value)"}, "ROWS BETWEEN 2 PRECEDING AND CURRENT ROW"),
      "SELECT event_id, sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS moving FROM event_k", {"event_id": "event_id", "moving": "CAST(moving AS DOUBLE)"}, "events")
_case("op_join_asof", lambda: Select(Window(Join(Select(scan("event_k", "user_id event_type"), "event_type = 'purchase'"), Select(scan("event_k", "user_id event_type", prefix="e_"), "e_event_type <> 'purchase'"), "user_id = e_user_id AND e_event_id < event_id"), ["event_id"], "e_event_id DESC", {"place": "row_number()"}), "place = 1"),
      "SELECT a.event_id, max(b.event_id) AS e_event_id FROM event_k a JOIN event_k b ON a.user_id = b.user_id AND b.event_id < a.event_id WHERE a.event_type = 'purchase' AND b.event_type <> 'purchase' GROUP BY a.event_id", {"event_id": "event_id", "e_event_id": "e_event_id"}, "events")
_case("op_string", lambda: Project(scan("part_k", "brand ptype"), {"pid": "pid", "s": "concat(upper(ptype), '/', substr(brand, 1, 5))"}), "SELECT pid, concat(upper(ptype), '/', substr(brand, 1, 5)) AS s FROM part_k", {"pid": "pid", "s": "s"})
_case("op_date", lambda: Project(scan("device", "odate"), {"did": "did", "y": "year(odate)", "m": "month(odate)"}), "SELECT did, year(odate) AS y, month(odate) AS m FROM device", {"did": "did", "y": "CAST(y AS INT)", "m": "CAST(m AS INT)"})
_case("op_math", lambda: Project(scan("cust", "bal"), {"ckey": "ckey", "r": "round(abs(bal), 0)", "k": "ckey % 7"}), "SELECT ckey, round(abs(bal), 0) AS r, ckey % 7 AS k FROM cust", {"ckey": "ckey", "r": "CAST(r AS DOUBLE)", "k": "CAST(k AS BIGINT)"}, "accounts")
_case("op_json", lambda: Project(scan("event_k", "props"), {"event_id": "event_id", "k": "get_json_object(props, '$.k')"}), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM event_k", {"event_id": "event_id", "k": "k"}, "events")
_case("op_text_view", lambda: average(Join(scan("doc", "lang n_chars"), scan("label", "quality"), "doc_id = ldoc"), ["lang"], "chars", "n_chars", [Agg("good", "sum", "quality"), Agg("n", "count_all")]),
      "SELECT lang, count(*) AS n, sum(quality) AS good, CAST(sum(n_chars) AS DOUBLE) / count(n_chars) AS chars FROM doc JOIN label ON doc_id = ldoc GROUP BY lang", {"lang": "lang", "n": "n", "good": "CAST(good AS BIGINT)", "chars": "chars"}, "flips")
_case("op_turns", lambda: GroupAgg(scan("turn_k", "role"), ["conv_id", "role"], [Agg("n", "count_all")]), "SELECT conv_id, role, count(*) AS n FROM turn_k GROUP BY conv_id, role", {"conv_id": "conv_id", "role": "role", "n": "n"}, "talk")

_case("op_project_arith", lambda: Project(scan("line", "ext disc"), {"lorder": "lorder", "lseq": "lseq", "net": "ext * (1 - disc)"}),
      "SELECT lorder, lseq, ext * (1 - disc) AS net FROM line", {"lorder": "lorder", "lseq": "lseq", "net": "CAST(net AS DOUBLE)"}, "lines")
_case("op_agg_lines", lambda: GroupAgg(scan("line", "flag qty"), ["flag"], [Agg("total", "sum", "qty"), Agg("n", "count_all")]),
      "SELECT flag, sum(qty) AS total, count(*) AS n FROM line GROUP BY flag", {"flag": "flag", "total": "CAST(total AS DOUBLE)", "n": "n"}, "lines")
_case("op_filter_range", lambda: Select(scan("device", "odate"), "odate >= DATE '1996-01-01' AND odate < DATE '1997-01-01'"), "SELECT did FROM device WHERE odate >= DATE '1996-01-01' AND odate < DATE '1997-01-01'", {"did": "did"})
_case("op_outer_full", lambda: full_outer(scan("doc", "lang"), Select(scan("label", "quality"), "quality = 1"), "doc_id = ldoc", {"doc_id": "BIGINT", "lang": "STRING"}, {"ldoc": "BIGINT", "quality": "INT"}),
      "SELECT doc_id, lang, ldoc, quality FROM (SELECT * FROM doc) d FULL JOIN (SELECT * FROM label WHERE quality = 1) l ON doc_id = ldoc", {"doc_id": "doc_id", "lang": "lang", "ldoc": "ldoc", "quality": "CAST(quality AS INT)"}, "flips")
_case("op_outer_right", lambda: right_outer(scan("label", "quality"), scan("doc", "lang"), "doc_id = ldoc", {"ldoc": "BIGINT", "quality": "INT"}),
      "SELECT doc_id, lang, quality FROM label RIGHT JOIN doc ON doc_id = ldoc", {"doc_id": "doc_id", "lang": "lang", "quality": "CAST(quality AS INT)"}, "flips")
_case("kd_join_two_aggs", lambda: Join(GroupAgg(scan("cust", "cnation bal"), ["cnation"], [Agg("total", "sum", "bal")]), GroupAgg(scan("supp", "snation sbal"), ["snation"], [Agg("stotal", "sum", "sbal")]), "cnation = snation AND total > stotal"),
      "SELECT cnation, total, stotal FROM (SELECT cnation, sum(bal) AS total FROM cust GROUP BY cnation) a JOIN (SELECT snation, sum(sbal) AS stotal FROM supp GROUP BY snation) b ON cnation = snation AND total > stotal",
      {"nation": "cnation", "total": "CAST(total AS DOUBLE)", "stotal": "CAST(stotal AS DOUBLE)"}, "accounts")
_RANKED = lambda: Window(scan("cust", "cnation bal"), ["cnation"], "bal DESC, ckey", {"place": "row_number()"})
_RANKED_SQL = "SELECT ckey, cnation, bal, row_number() OVER (PARTITION BY cnation ORDER BY bal DESC, ckey) AS place FROM cust"
_case("kd_window_select", lambda: Select(_RANKED(), "place <= 3"), f"SELECT * FROM ({_RANKED_SQL}) w WHERE place <= 3", {"ckey": "ckey", "nation": "cnation", "place": "CAST(place AS INT)"}, "accounts")
_case("kd_window_join", lambda: Join(Select(_RANKED(), "cnation IS NOT NULL"), scan("supp", "snation sbal"), "cnation = snation AND place = skey % 10 + 1"),
      f"SELECT ckey, skey, place FROM ({_RANKED_SQL}) w JOIN supp ON cnation = snation AND place = skey % 10 + 1", {"ckey": "ckey", "skey": "skey", "place": "CAST(place AS INT)"}, "accounts")
_case("op_array", lambda: Project(scan("emb", "embedding"), {"vec_id": "vec_id", "width": "size(embedding)", "first": "element_at(embedding, 1)", "last": "element_at(embedding, -1)"}),
      "SELECT vec_id, len(embedding) AS width, embedding[1] AS first, embedding[-1] AS last FROM emb", {"vec_id": "vec_id", "width": "CAST(width AS INT)", "first": "CAST(first AS DOUBLE)", "last": "CAST(last AS DOUBLE)"}, "vectors")
_case("op_map", lambda: Project(scan("event_k", "props"), {"event_id": "event_id", "k": "element_at(from_json(props, 'MAP<STRING,STRING>'), 'k')", "n": "cardinality(from_json(props, 'MAP<STRING,STRING>'))"}),
      "SELECT event_id, json_extract_string(props, '$.k') AS k, len(json_keys(props)) AS n FROM event_k", {"event_id": "event_id", "k": "k", "n": "CAST(n AS INT)"}, "events")
# deterministic user functions, registered by workloads.functions before the plan is compiled
_case("op_udf", lambda: Project(scan("part_k", "brand ptype"), {"pid": "pid", "s": "kd_reversed(ptype)"}), "SELECT pid, reverse(ptype) AS s FROM part_k", {"pid": "pid", "s": "s"})
_case("op_pandas_udf", lambda: Project(scan("part_k", "price size"), {"pid": "pid", "v": "kd_scaled(CAST(price AS DOUBLE), size)"}), "SELECT pid, CAST(price AS DOUBLE) * size AS v FROM part_k", {"pid": "pid", "v": "CAST(v AS DOUBLE)"})
_case("op_udaf", lambda: GroupAgg(scan("part_k", "brand price"), ["brand"], [Agg("span", "kd_span", "CAST(price AS DOUBLE)")]), "SELECT brand, CAST(max(price) AS DOUBLE) - CAST(min(price) AS DOUBLE) AS span FROM part_k GROUP BY brand", {"brand": "brand", "span": "round(span, 4)"})
_case("op_udtf", lambda: Lateral(scan("part_k", "ptype"), "kd_words(ptype)", "place", ["word"]),
      "SELECT pid, place, string_split(ptype, ' ')[place] AS word FROM (SELECT pid, ptype, unnest(generate_series(1, len(string_split(ptype, ' ')))) AS place FROM part_k) q", {"pid": "pid", "place": "CAST(place AS INT)", "word": "word"})

# --- sweeps: the aggregate view by diff size d, selectivity s, fan-out f and number of joins j --------------------


def fan(f: int) -> str:
    """About f of the thirty links of a part."""
    return f"(l_orderkey * 7 + l_partkey * 13) % 30 < {f}"


def sweep(d: int = 200, s: int = 20, f: int = 10, j: int = 2, method: str = "key", options: Options = Options()) -> Case:
    """j: joins in all; beyond two, one-to-one tables on (device, part) join in. s = 100 disables the selection."""
    link = f"SELECT DISTINCT l_orderkey AS ldid, l_partkey AS lpid FROM lineitem WHERE {fan(f)}"
    device = f"SELECT o_orderkey AS did, CASE WHEN o_orderkey % 100 < {s} THEN 'hit' ELSE 'miss' END AS category FROM orders"
    more = {"s_link": (["ldid", "lpid"], link), "s_device": (["did"], device)}
    cols = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    sql = "part_k JOIN s_link ON pid = lpid JOIN s_device ON ldid = did"
    for i in range(j - 2):
        more[f"ext{i}"] = ([f"e{i}d", f"e{i}p"], f"SELECT l_orderkey AS e{i}d, l_partkey AS e{i}p, min({cols[i]}) AS e{i}v FROM lineitem GROUP BY l_orderkey, l_partkey")
        sql += f" JOIN ext{i} ON ldid = e{i}d AND lpid = e{i}p"

    def plan():
        out = Join(Join(scan("part_k", "price"), Scan("s_link", {"ldid": "ldid", "lpid": "lpid"}, ["ldid", "lpid"]), "pid = lpid"), Scan("s_device", {"did": "did", "category": "category"}, ["did"]), "ldid = did")
        for i in range(j - 2):
            names = [f"e{i}d", f"e{i}p"]
            out = Join(out, Scan(f"ext{i}", {n: n for n in [*names, f"e{i}v"]}, names), f"ldid = e{i}d AND lpid = e{i}p")
        out = Select(out, "category = 'hit'") if s < 100 else out
        return GroupAgg(out, ["did"], [Agg("cost", "sum", "price")])

    where = " WHERE category = 'hit'" if s < 100 else ""
    change = {"part_k": f"SELECT pid, CASE WHEN pid < {d} THEN CAST(price + 1.00 AS DECIMAL(12,2)) ELSE price END AS price, brand, ptype, size FROM {{t}}"}
    return Case(plan, f"SELECT did, sum(price) AS cost FROM {sql}{where} GROUP BY did", "price", AGG_SHOW, more, options, method, change)


SWEEPS: dict[str, dict] = {f"d_{d}": {"d": d} for d in (100, 200, 300, 400, 500)}
SWEEPS |= {f"s_{s}": {"s": s} for s in (6, 12, 25, 50, 100)} | {f"f_{f}": {"f": f} for f in (5, 10, 15, 20, 25)} | {f"j_{j}": {"j": j, "s": 100} for j in (2, 3, 4, 5, 6)}
for _n, _p in SWEEPS.items():
    CASES[f"sweep_{_n}"] = sweep(**_p)
    CASES[f"row_sweep_{_n}"] = replace(CASES[f"sweep_{_n}"], method="row")
