"""Streams of modifications: captured, logged, netted per micro-batch, and maintained once per batch.

A micro-batch is logged and maintained before the next one starts, so no state
outlives a batch but the stores; a batch that comes again is known by its id in
the commit record. For consumers without a store, ``latest_state`` keeps the
running state of each key in Spark's state store. Rows behind the watermark go to
a side log with the reason, not into the view.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from keydelta.delta.model import POST, DeltaSchema
from keydelta.engine import Engine
from keydelta.sources.store import Folder, VersionedStore, shared_dir, spill

FILES = 2  # of each slice: tasks of a micro-batch


def event_stream(spark: SparkSession, sf_dir: str, parts: int = 4, delayed: Column | None = None) -> DataFrame:
    """The events table as a file stream of ``parts`` micro-batches in (ts, event_id) order, with event time in UTC.

    delayed: rows of the first slice that come with the last one instead.
    """
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    path = f"{shared_dir(spark)}/stream"
    last = rows.agg(F.max("event_id")).first()[0] or 0
    slice_ = F.lit(parts - 1)
    for k in reversed(range(parts - 1)):
        slice_ = F.when(F.col("event_id") < (k + 1) * (last + 1) // parts, k).otherwise(slice_)
    if delayed is not None:
        slice_ = F.when((slice_ == 0) & delayed, parts - 1).otherwise(slice_)
    for k in range(parts):
        rows.where(slice_ == k).repartition(FILES).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", FILES).parquet(path)


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a bounded stream to its end: append gives the files written, complete the last batch's whole result."""
    spark = stream.sparkSession
    base = shared_dir(spark)
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    if mode != "complete":
        raise ValueError("updates are kept by run_to_store")
    kept: dict[str, DataFrame] = {}

    def keep(df: DataFrame, batch: int) -> None:
        kept["last"] = spill(df)

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()
    return kept["last"]


def run_to_store(stream: DataFrame, ids: Sequence[str]) -> DataFrame:
    """Run a bounded stream of updates to its end: each micro-batch's rows replace those of their keys in a versioned store."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession)
    store = VersionedStore(spark, f"{base}/state", ids)
    store.create(spark.createDataFrame([], stream.schema))
    attrs = tuple(c for c in stream.columns if c not in ids)

    def keep(df: DataFrame, batch: int) -> None:
        rows = df.select(*ids, *[F.col(c).alias(POST + c) for c in attrs])
        store.commit(f"batch-{batch}", [(DeltaSchema("", "ins", tuple(ids), (), attrs), rows)])

    stream.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()
    return store.read()


def maintain_stream(stream: DataFrame, engine: Engine, table: str, changes: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
    """Per micro-batch: the changes (log rows) that its rows mean for the table as it is, logged and maintained."""
    base = shared_dir(stream.sparkSession)

    def batch(df: DataFrame, number: int) -> None:
        engine.log(table, spill(changes(df, engine.now(table))), f"stream-{number}")
        engine.maintain()

    stream.writeStream.foreachBatch(batch).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()


def customer_changes(events: DataFrame, now: DataFrame, new_ids: int) -> DataFrame:
    """Log rows for customers (ckey, cnation, bal): purchases add to the balance and views move the customer until an error
    deletes it; a signup makes customer new_ids + user once; clicks change nothing. Events of unknown customers are void."""
    mine = events.where("event_type IN ('purchase', 'view', 'error')").join(now, F.col("user_id") == F.col("ckey"))
    upto = Window.partitionBy("ckey").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    add = F.when(F.col("event_type") == "purchase", F.col("value").cast("decimal(12,2)")).otherwise(F.lit(0).cast("decimal(12,2)"))
    to = F.when(F.col("event_type") == "view", (F.col("event_id") % 25).cast("int"))
    mine = mine.withColumns({
        "gone": F.count(F.when(F.col("event_type") == "error", 1)).over(upto), "new_bal": (F.col("bal") + F.sum(add).over(upto)).cast("decimal(12,2)"),
        "new_nation": F.coalesce(F.last(to, True).over(upto), F.col("cnation")),
    })
    before = Window.partitionBy("ckey").orderBy("event_id")
    mine = mine.withColumns({"old_bal": F.coalesce(F.lag("new_bal").over(before), "bal"), "old_nation": F.coalesce(F.lag("new_nation").over(before), "cnation")})
    mine = mine.where((F.col("gone") == 0) | (F.col("gone") == 1) & (F.col("event_type") == "error"))
    row = lambda key, nation, bal: F.struct(key.alias("ckey"), nation.cast("int").alias("cnation"), bal.cast("decimal(12,2)").alias("bal"))
    told = mine.select(
        F.col("event_id").alias("seq"), F.when(F.col("event_type") == "error", "D").otherwise("U").alias("op"), row(F.col("ckey"), F.col("old_nation"), F.col("old_bal")).alias("pre"),
        F.when(F.col("event_type") != "error", row(F.col("ckey"), F.col("new_nation"), F.col("new_bal"))).alias("post"),
    )
    joined = events.where("event_type = 'signup'").groupBy((F.col("user_id") + new_ids).alias("ckey"), "user_id").agg(F.min("event_id").alias("seq")).join(now.select("ckey"), "ckey", "left_anti")
    made = row(F.col("ckey"), F.col("user_id") % 25, F.lit(0))
    return told.unionByName(joined.select("seq", F.lit("I").alias("op"), F.when(F.lit(False), made).alias("pre"), made.alias("post")))


def split_late(stream: DataFrame, time: str, delay: int) -> tuple[DataFrame, DataFrame]:
    """(rows in time, late rows with reason) of a bounded stream. The watermark of a micro-batch is the latest event time of
    the batches before it less ``delay`` seconds; every batch writes under its number, so one that comes again overwrites."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession)
    marks = Folder(spark, f"{base}/marks")

    def batch(df: DataFrame, number: int) -> None:
        held = [json.loads(marks.text(n))["latest"] for n in marks.names() if int(n) < number]
        known = [x for x in held if x is not None]
        micros = F.unix_micros(time)
        late = micros < F.lit(max(known) - delay * 1_000_000) if known else F.lit(False)
        df = spill(df.withColumn("__late", F.coalesce(late, F.lit(False))))
        df.where("NOT __late").drop("__late").write.mode("overwrite").parquet(f"{base}/rows/batch={number}")
        df.where("__late").drop("__late").withColumn("reason", F.lit("behind the watermark")).write.mode("overwrite").parquet(f"{base}/late/batch={number}")
        marks.create(f"{number:012d}", json.dumps({"latest": df.agg(F.max(F.unix_micros(time))).first()[0]}))

    stream.writeStream.foreachBatch(batch).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{base}/rows"), spark.read.parquet(f"{base}/late")


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"))


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame, late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def latest_state(stream: DataFrame) -> DataFrame:
    """user_id, events, last_event: the running state of each key, updated per micro-batch in the state store."""

    def update(key, frames, state: GroupState):
        n, last = state.get if state.exists else (0, -1)
        for pdf in frames:
            n += len(pdf)
            last = max(last, int(pdf["event_id"].max()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "last_event": [last]})

    return stream.groupBy("user_id").applyInPandasWithState(update, "user_id long, events long, last_event long", "n long, last long", "update", GroupStateTimeout.NoTimeout)
