"""Views over a social network: users, followers, posts, reposts, mentions and topics derived from the given tables."""

from __future__ import annotations

from keydelta.plans.nodes import Agg, GroupAgg, Join, Scan, Select, average
from keydelta.plans.script import Options
from keydelta.workloads.runner import Case

_N = "(SELECT count(*) FROM customer)"


def _each(n: int) -> str:
    return "(SELECT CAST(p_partkey AS BIGINT) + 1 AS j FROM part WHERE p_partkey < " + str(n) + ") js"


#: Friends per user follow the reported hundred; where the given customers are fewer, distinct pairs are fewer too.
MORE: dict[str, tuple[list[str], str]] = {
    "follows": (["fuid", "fid"], f"SELECT DISTINCT c_custkey AS fuid, (c_custkey * j + j * j) % {_N} AS fid FROM customer CROSS JOIN {_each(100)} WHERE (c_custkey * j + j * j) % {_N} <> c_custkey"),
    "repost": (["rmid", "ruid"], f"SELECT DISTINCT o_orderkey AS rmid, (o_orderkey * 31 + 17 * j) % {_N} AS ruid FROM orders CROSS JOIN {_each(2)} WHERE o_orderkey % 10 = 0"),
    "mention": (["nmid", "muid"], f"SELECT DISTINCT o_orderkey AS nmid, (o_orderkey * 13 + 29 * j) % {_N} AS muid FROM orders CROSS JOIN {_each(2)} WHERE o_orderkey % 5 = 0"),
    "topic": (["tmid", "tag"], f"SELECT DISTINCT o_orderkey AS tmid, (o_orderkey * 7 + j) % 200 AS tag FROM orders CROSS JOIN {_each(2)} WHERE o_orderkey % 5 < 2"),
}
_IN = "posted_at >= DATE '1996-01-01' AND posted_at < DATE '1998-01-01'"


def _link(name: str, prefix: str = "") -> Scan:
    key = MORE[name][0]
    return Scan(name, {prefix + c: c for c in key}, [prefix + c for c in key])


def _post(ranged: bool = True):
    s = Scan("post", {"mid": "mid", "author": "author", "posted_at": "posted_at"}, ["mid"])
    return Select(s, _IN) if ranged else s


def _people(p: str, *cols: str) -> Scan:
    return Scan("person", {p + c: c for c in ("uid", *cols)}, [p + "uid"])


def _person(p: str = "") -> Scan:
    return _people(p, "city", "tweetsnum", "favornum")


def _q7():
    g = GroupAgg(Join(_link("mention"), _post(), "nmid = mid"), ["muid"], [Agg("n", "count_all")])
    return Join(g, _person(), "muid = uid")


def _pairs(rows, left: str, right: str):
    g = GroupAgg(rows, [left, right], [Agg("n", "count_all")])
    return Join(Join(g, _person(), f"{left} = uid"), _person("b_"), f"{right} = b_uid")


def _q10():
    return _pairs(Join(_link("repost"), _post(), "rmid = mid"), "author", "ruid")


def _q11():
    return _pairs(Join(_link("repost"), _link("repost", "b_"), "rmid = b_rmid AND ruid < b_ruid"), "ruid", "b_ruid")


def _q15():
    g = GroupAgg(Join(_link("topic"), _post(), "tmid = mid"), ["author", "tag"], [Agg("n", "count_all")])
    return Join(g, _person(), "author = uid")


def _q18():
    return _pairs(Join(_link("mention"), _post(False), "nmid = mid"), "author", "muid")


def _s1():
    # cities meet in the join of both hops: joined by fid alone it would hold every path of two, one in 25 of which is wanted
    begins = Join(_link("follows"), _people("", "city"), "fuid = uid")
    ends = Join(_link("follows", "b_"), _people("b_", "city", "tweetsnum"), "b_fid = b_uid")
    return GroupAgg(Select(Join(begins, ends, "fid = b_fuid AND city = b_city"), "uid <> b_uid"), ["uid"], [Agg("total", "sum", "b_tweetsnum")])


def _s2():
    rows = Join(Join(_link("repost"), _post(False), "rmid = mid"), _person(), "ruid = uid")
    return GroupAgg(rows, ["author"], [Agg("total", "sum", "tweetsnum")])


def _s3():
    rows = Join(Join(_link("topic"), _post(False), "tmid = mid"), _person(), "author = uid")
    return average(rows, ["tag"], "favor", "favornum", [Agg("total", "sum", "tweetsnum")])


_P = {"tweetsnum": "tweetsnum", "favornum": "favornum"}
_PB = {"b_tweetsnum": "b_tweetsnum", "b_favornum": "b_favornum"}


def _pair_sql(inner: str, a: str, b: str) -> str:
    return f"SELECT {a}, {b}, n, p.tweetsnum, p.favornum, q.tweetsnum AS b_tweetsnum, q.favornum AS b_favornum FROM ({inner}) g JOIN person p ON g.{a} = p.uid JOIN person q ON g.{b} = q.uid"


VIEWS: dict[str, Case] = {
    "q7": Case(_q7, f"SELECT muid, n, tweetsnum, favornum FROM (SELECT muid, count(*) AS n FROM mention JOIN post ON nmid = mid WHERE {_IN} GROUP BY muid) g JOIN person ON muid = uid", "social", {"muid": "muid", "n": "n"} | _P, MORE),
    "q10": Case(_q10, _pair_sql(f"SELECT author, ruid, count(*) AS n FROM repost JOIN post ON rmid = mid WHERE {_IN} GROUP BY author, ruid", "author", "ruid"), "social", {"author": "author", "ruid": "ruid", "n": "n"} | _P | _PB, MORE),
    "q11": Case(_q11, _pair_sql("SELECT a.ruid, b.ruid AS b_ruid, count(*) AS n FROM repost a JOIN repost b ON a.rmid = b.rmid AND a.ruid < b.ruid GROUP BY a.ruid, b.ruid", "ruid", "b_ruid"), "social", {"ruid": "ruid", "b_ruid": "b_ruid", "n": "n"} | _P | _PB, MORE),
    "q15": Case(_q15, f"SELECT author, tag, n, tweetsnum, favornum FROM (SELECT author, tag, count(*) AS n FROM topic JOIN post ON tmid = mid WHERE {_IN} GROUP BY author, tag) g JOIN person ON author = uid", "social", {"author": "author", "tag": "tag", "n": "n"} | _P, MORE),
    "q18": Case(_q18, _pair_sql("SELECT author, muid, count(*) AS n FROM mention JOIN post ON nmid = mid GROUP BY author, muid", "author", "muid"), "social", {"author": "author", "muid": "muid", "n": "n"} | _P | _PB, MORE),
    "s1": Case(_s1, "SELECT p.uid, sum(q.tweetsnum) AS total FROM follows a JOIN follows b ON a.fid = b.fuid JOIN person p ON a.fuid = p.uid JOIN person q ON b.fid = q.uid WHERE p.city = q.city AND p.uid <> q.uid GROUP BY p.uid", "social", {"uid": "uid", "total": "CAST(total AS BIGINT)"}, MORE, Options(cache="always")),
    "s2": Case(_s2, "SELECT author, sum(tweetsnum) AS total FROM repost JOIN post ON rmid = mid JOIN person ON ruid = uid GROUP BY author", "social", {"author": "author", "total": "CAST(total AS BIGINT)"}, MORE, Options(cache="always")),
    "s3": Case(_s3, "SELECT tag, sum(tweetsnum) AS total, CAST(sum(favornum) AS DOUBLE) / count(favornum) AS favor FROM topic JOIN post ON tmid = mid JOIN person ON author = uid GROUP BY tag", "social", {"tag": "tag", "total": "CAST(total AS BIGINT)", "favor": "favor"}, MORE),
}


def cases() -> dict[str, Case]:
    from dataclasses import replace

    out = {f"social_{n}": c for n, c in VIEWS.items()} | {f"row_social_{n}": replace(c, method="row") for n, c in VIEWS.items()}
    for n in ("s1", "s2"):
        out[f"social_{n}_nocache"] = replace(VIEWS[n], options=Options(cache="never"))
        out[f"social_{n}_auto"] = replace(VIEWS[n], options=Options(cache="auto"))
    return out


