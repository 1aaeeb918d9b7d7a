"""Base relations of the workloads, as SQL that Spark and DuckDB both run over the given tables."""

from __future__ import annotations

from collections.abc import Collection

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: relation -> (key columns, SQL over the given tables). Money is decimal so that sums do not depend on order.
RELATIONS: dict[str, tuple[list[str], str]] = {
    "part_k": (["pid"], "SELECT p_partkey AS pid, CAST(p_retailprice AS DECIMAL(12,2)) AS price, p_brand AS brand, p_type AS ptype, CAST(p_size AS INT) AS size FROM part"),
    "device": (["did"], "SELECT o_orderkey AS did, o_orderpriority AS category, o_custkey AS cust, o_orderstatus AS status, CAST(o_orderdate AS DATE) AS odate FROM orders"),
    "link": (["ldid", "lpid"], "SELECT DISTINCT l_orderkey AS ldid, l_partkey AS lpid FROM lineitem"),
    "cust": (["ckey"], "SELECT c_custkey AS ckey, c_nationkey AS cnation, CAST(c_acctbal AS DECIMAL(12,2)) AS bal, c_mktsegment AS segment FROM customer"),
    "supp": (["skey"], "SELECT s_suppkey AS skey, s_nationkey AS snation, CAST(s_acctbal AS DECIMAL(12,2)) AS sbal FROM supplier"),
    "nation_k": (["nkey"], "SELECT n_nationkey AS nkey, n_name AS nname, n_regionkey AS nregion FROM nation"),
    "region_k": (["rkey"], "SELECT r_regionkey AS rkey, r_name AS rname FROM region"),
    "event_k": (["event_id"], "SELECT event_id, user_id, event_type, CAST(value AS DECIMAL(12,2)) AS value, props, CAST(ts AS TIMESTAMP) AS ts FROM events"),
    "line": (
        ["lorder", "lseq"],
        "SELECT l_orderkey AS lorder, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, "
        "l_returnflag, l_linestatus, l_shipdate) AS BIGINT) AS lseq, l_partkey AS lpart, CAST(l_quantity AS DECIMAL(12,2)) AS qty, CAST(l_extendedprice AS DECIMAL(12,2)) AS ext, "
        "CAST(l_discount AS DECIMAL(12,2)) AS disc, l_returnflag AS flag FROM lineitem",
    ),
    "emb": (["vec_id"], "SELECT vec_id, embedding FROM embeddings"),
    "doc": (["doc_id"], "SELECT doc_id, lang, source, n_chars FROM documents"),
    "label": (["ldoc"], "SELECT doc_id AS ldoc, quality, toxic FROM labels"),
    "turn_k": (["conv_id", "turn"], "SELECT conv_id, turn, role FROM conversations"),
    "person": (["uid"], "SELECT c_custkey AS uid, c_nationkey AS city, CAST(floor(abs(c_acctbal)) AS BIGINT) AS tweetsnum, CAST(c_custkey % 97 AS BIGINT) AS favornum FROM customer"),
    "post": (["mid"], "SELECT o_orderkey AS mid, o_custkey AS author, CAST(o_orderdate AS DATE) AS posted_at FROM orders"),
}

#: table -> (columns, table whose key they hold)
FOREIGN_KEYS = (
    ("link", ("ldid",), "device"), ("link", ("lpid",), "part_k"), ("device", ("cust",), "cust"), ("cust", ("cnation",), "nation_k"), ("supp", ("snation",), "nation_k"),
    ("nation_k", ("nregion",), "region_k"), ("line", ("lpart",), "part_k"), ("label", ("ldoc",), "doc"), ("post", ("author",), "person"), ("repost", ("rmid",), "post"),
    ("repost", ("ruid",), "person"), ("mention", ("nmid",), "post"), ("mention", ("muid",), "person"), ("topic", ("tmid",), "post"), ("follows", ("fuid",), "person"), ("follows", ("fid",), "person"),
)

TABLES = "region nation customer supplier part orders lineitem events documents labels conversations embeddings".split()


def views(spark: SparkSession, sf_dir: str, spread: Collection[str] = ()) -> None:
    """Register the given tables as temporary views. spread: tables whose rows are dealt over all cores, because relations
    make many rows of each; one small file would be one task."""
    for t in TABLES:
        df = spark.read.parquet(f"{sf_dir}/{t}.parquet")
        (df.repartition(4 * spark.sparkContext.defaultParallelism) if t in spread else df).createOrReplaceTempView(t)


FORMATS = {"parquet": {}, "csv": {"header": "true"}, "json": {}}


def from_files(spark: SparkSession, fmt: str, path: str, schema: str, key: list[str]) -> DataFrame:
    """A keyed relation from files of a format; the schema is given, never inferred, and the key is tested."""
    if fmt not in FORMATS:
        raise ValueError(f"{fmt} is none of {sorted(FORMATS)}")
    df = spark.read.format(fmt).options(**FORMATS[fmt]).schema(schema).load(path)
    validate_key(df, key)
    return df


def relation(spark: SparkSession, name: str) -> DataFrame:
    return spark.sql(RELATIONS[name][1])


def key_of(name: str) -> list[str]:
    return RELATIONS[name][0]


def validate_key(df: DataFrame, key: list[str]) -> None:
    """Registering a relation under columns that are no key must fail."""
    bad = df.groupBy(*key).agg(F.count("*").alias("n")).where("n > 1")
    if not bad.isEmpty():
        raise ValueError(f"({', '.join(key)}) is not a key: {bad.first()}")
