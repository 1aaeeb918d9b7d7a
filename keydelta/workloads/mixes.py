"""Modification mixes: post-states of the base relations as SQL that Spark and DuckDB both run.

Each entry rewrites one relation; ``{t}`` is the relation before the batch. All
rules are arithmetic in the keys, so a run and its oracle see the same batch.
"""

from __future__ import annotations

D = 200  # changed parts of the price mix

_PRICE = "SELECT pid, CASE WHEN pid < {d} THEN CAST(price + 1.00 AS DECIMAL(12,2)) ELSE price END AS price, brand, ptype, size FROM {t}"
_TOGGLE = "CASE WHEN did % 97 = 0 THEN CASE WHEN category = '1-URGENT' THEN '5-LOW' ELSE '1-URGENT' END ELSE category END"
_MOVE = "CASE WHEN did % 89 = 0 THEN (cust + 1) % (SELECT count(*) FROM customer) ELSE cust END"
_NEW_PART = "SELECT (SELECT count(*) FROM part) + i AS pid, CAST(100.00 + i AS DECIMAL(12,2)) AS price, 'Brand#99' AS brand, 'NEW' AS ptype, CAST(i AS INT) AS size FROM (SELECT CAST(p_partkey AS BIGINT) AS i FROM part WHERE p_partkey < 20) n"
_NEW_DEVICE = "SELECT (SELECT count(*) FROM orders) + i AS did, CASE WHEN i % 2 = 0 THEN '1-URGENT' ELSE '5-LOW' END AS category, i AS cust, 'N' AS status, DATE '1999-01-01' AS odate FROM (SELECT CAST(p_partkey AS BIGINT) AS i FROM part WHERE p_partkey < 50) n"
_NEW_LINK = """SELECT DISTINCT ldid, lpid FROM (
  SELECT (SELECT count(*) FROM orders) + i AS ldid, (SELECT count(*) FROM part) + i % 20 AS lpid FROM (SELECT CAST(p_partkey AS BIGINT) AS i FROM part WHERE p_partkey < 50) n
  UNION ALL SELECT (SELECT count(*) FROM orders) + i, i FROM (SELECT CAST(p_partkey AS BIGINT) AS i FROM part WHERE p_partkey < 50) n
  UNION ALL SELECT i, (SELECT count(*) FROM part) + i % 20 FROM (SELECT CAST(p_partkey AS BIGINT) AS i FROM part WHERE p_partkey < 50) n)"""
_DEVICE = "SELECT did, {category} AS category, {cust} AS cust, status, odate FROM {{t}}"

MIXES: dict[str, dict[str, str]] = {
    "price": {"part_k": _PRICE.replace("{d}", str(D))},
    "price_dummy": {"part_k": "SELECT pid, CASE WHEN pid NOT IN (SELECT l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT' AND l_partkey % 7 <> 0) THEN CAST(price + 1.00 AS DECIMAL(12,2)) ELSE price END AS price, brand, ptype, size FROM {t}"},
    "category": {"device": _DEVICE.format(category=_TOGGLE, cust="cust")},
    "relink": {"device": _DEVICE.format(category="category", cust=_MOVE)},  # for views that join devices with customers
    "insert": {"part_k": "SELECT * FROM {t} UNION ALL " + _NEW_PART, "device": "SELECT * FROM {t} UNION ALL " + _NEW_DEVICE, "link": "SELECT * FROM {t} UNION ALL " + _NEW_LINK},
    "delete": {"device": "SELECT * FROM {t} WHERE did % 101 <> 0", "link": "SELECT * FROM {t} WHERE ldid % 101 <> 0"},
    "dangling": {"device": "SELECT * FROM {t} WHERE did % 101 <> 0"},
    "mixed": {
        "part_k": _PRICE.replace("{d}", str(D)) + " UNION ALL " + _NEW_PART,
        "device": _DEVICE.format(category=_TOGGLE, cust=_MOVE) + " WHERE did % 101 <> 0 UNION ALL " + _NEW_DEVICE,
        "link": "SELECT * FROM {t} WHERE ldid % 101 <> 0 UNION ALL SELECT * FROM (" + _NEW_LINK + ") x WHERE ldid % 101 <> 0",
    },
    "null": {
        "part_k": "SELECT pid, CASE WHEN pid % 53 = 0 THEN NULL ELSE price END AS price, brand, ptype, size FROM {t}",
        "device": "SELECT did, CASE WHEN did % 53 = 0 THEN NULL ELSE category END AS category, cust, status, odate FROM {t}",
    },
    "empty": {"part_k": "SELECT * FROM {t}"},
    "accounts": {
        "cust": "SELECT ckey, CASE WHEN ckey % 7 = 0 THEN (cnation + 3) % 25 ELSE cnation END AS cnation, CASE WHEN ckey % 5 = 0 THEN CAST(bal + 10.00 AS DECIMAL(12,2)) ELSE bal END AS bal, CASE WHEN ckey % 31 = 0 THEN NULL ELSE segment END AS segment FROM {t} WHERE ckey % 41 <> 0 UNION ALL SELECT ckey + (SELECT max(c_custkey) + 1 FROM customer), cnation, bal, segment FROM {t} WHERE ckey % 43 = 0",
        "supp": "SELECT skey, CASE WHEN skey % 7 = 0 THEN (snation + 3) % 25 ELSE snation END AS snation, CASE WHEN skey % 5 = 0 THEN CAST(sbal + 100.00 AS DECIMAL(12,2)) ELSE sbal END AS sbal FROM {t} WHERE skey % 11 <> 3",
    },
    "flips": {"label": "SELECT ldoc, CASE WHEN ldoc % 3 = 0 THEN 1 - quality ELSE quality END AS quality, toxic FROM {t} WHERE ldoc % 13 <> 0", "doc": "SELECT doc_id, lang, source, CASE WHEN doc_id % 4 = 0 THEN n_chars + 5 ELSE n_chars END AS n_chars FROM {t}"},
    "talk": {"turn_k": "SELECT * FROM {t} WHERE (conv_id + turn) % 9 <> 0 UNION ALL SELECT conv_id, turn + 1000, 'user' FROM {t} WHERE conv_id % 5 = 0"},
    "events": {"event_k": "SELECT event_id, user_id, event_type, CASE WHEN event_id % 6 = 0 THEN CAST(value + 1 AS DECIMAL(12,2)) ELSE value END AS value, props, ts FROM {t} WHERE event_id % 17 <> 0"},
    "lines": {"line": "SELECT lorder, lseq, lpart, qty, ext, CASE WHEN lorder % 13 = 0 THEN CAST(disc + 0.01 AS DECIMAL(12,2)) WHEN lorder % 29 = 0 THEN NULL ELSE disc END AS disc, flag FROM {t} WHERE lorder % 17 <> 0"},
    "vectors": {"emb": "SELECT vec_id, embedding FROM {t} WHERE vec_id % 7 <> 0"},
    "social": {"person": "SELECT uid, city, CASE WHEN uid < 100 THEN tweetsnum + 1 ELSE tweetsnum END AS tweetsnum, CASE WHEN uid < 100 THEN favornum + 2 ELSE favornum END AS favornum FROM {t}"},
}

#: The same batches in another form where Spark would run the one above in a nested loop: NOT IN outside a WHERE has no
#: hash join. The set below holds no null (a null fails the test of l_partkey), nor does the key, so both forms agree.
SPARK_FORMS: dict[str, dict[str, str]] = {
    "price_dummy": {"part_k": "SELECT pid, CASE WHEN held IS NULL THEN CAST(price + 1.00 AS DECIMAL(12,2)) ELSE price END AS price, brand, ptype, size FROM {t} LEFT JOIN (SELECT DISTINCT l_partkey AS held FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT' AND l_partkey % 7 <> 0) h ON pid = held"},
}
