"""What the operators of this subpackage share: shared storage and columns of a source."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: characters other than space and \t \n \v \f \r.
WORD_RE = r"[^\x20\x09-\x0D]+"
GAP_RE = r"[\x20\x09-\x0D]+"

_own_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir, which driver and executors share.

    Where that setting is missing, a temporary folder of this process takes its
    place with a local master only: on a cluster executors would not see it.
    """
    base = spark.conf.get("spark.checkpoint.dir", "") or ""
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _own_dir:
            _own_dir.append(tempfile.mkdtemp(prefix="keydelta-llm-"))
        base = f"file://{_own_dir[0]}"
    return f"{base.rstrip('/')}/llm-{uuid.uuid4().hex[:12]}"


def spill(df: DataFrame, codec: str = "zstd") -> DataFrame:
    """Write a frame to shared storage and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark)
    df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.spilled_to = path
    return out


def discard(df: DataFrame) -> None:
    """Delete what ``spill`` wrote for this frame; only when nothing that is still to be computed reads it."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df.spilled_to)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(value: Column, body) -> Column:
    """body(value) with value computed once: a one-element transform binds it to a lambda variable."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    """Array of words of a text; of null, the empty array."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), GAP_RE), lambda w: w != "")


def word_count(text: Column) -> Column:
    """Number of words as long, 0 for null, without building the words: gaps that a word follows, plus a leading word."""
    t = F.coalesce(text, F.lit(""))
    return F.regexp_count(t, F.lit(WORD_RE)).cast("long")
