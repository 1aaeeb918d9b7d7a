"""Mixing sources to target weights by exponential keys.

Targets: sources in code-point order (null last) weigh a repeating pattern and
share the size of everything by weight; no target exceeds ``most`` times its
source's size, and what is cut off is shared again by weight. The fixed point is
computed directly: with sources ordered by most * size / weight, a prefix is
capped and the rest shares what is left.

Selection: floor(target / source size) complete epochs take every document.
For the fractional rest each document draws an exponential key -ln(u) / quality
weight (u from a hash of its id and the seed), and the documents with the
smallest keys are taken until the rest is used up; the document that crosses the
budget is taken if at least half of it fits. Heavier documents thus tend to come
first, as in weighted sampling without replacement.

A source may hold any share of all rows, so its documents are never sorted in
one task: keys fall into buckets of a monotone map, bucket sums are added up per
source, and only the bucket in which a budget ends has its documents sorted.

Null text has size 0 and takes part like any other. Repeated rows (same id) are
separate documents with equal keys; among equal keys order is by id, then size.
Zero-size sources get target 0. An empty table gives no rows. Reruns agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keydelta.llm.common import spill, word_count

PATTERN = (5, 2, 1)
MOST = 3
BUCKETS = 4096


def targets(sizes: DataFrame, pattern: tuple[int, ...] = PATTERN, most: int = MOST) -> DataFrame:
    """source, source_size -> with weight and target. One row per source; all exact integers until one division.

    The row order of a source list needs one task, as any ranking does; it holds sources, not documents.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(w) for w in pattern]), ((F.row_number().over(by_name) - 1) % len(pattern) + 1).cast("int"))
    everything = Window.partitionBy()
    # Sources in the order in which they are capped; capped before this one: sizes and weights.
    order = Window.orderBy((F.col("source_size") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    after = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    ranked = (
        sizes.withColumn("weight", weight.cast("long"))
        .withColumn("total", F.sum("source_size").over(everything))
        .withColumn("left", F.col("total") - most * F.coalesce(F.sum("source_size").over(before), F.lit(0)))
        .withColumn("weights", F.sum("weight").over(after))
        .withColumn("capped", most * F.col("source_size") * F.col("weights") <= F.col("weight") * F.col("left"))
    )
    # The first uncapped source fixes the level of all that follow it: each of those has a larger cap.
    whole = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = F.first(F.when(~F.col("capped"), F.struct("left", "weights")), ignorenulls=True).over(whole)
    return (
        ranked.withColumn("level", level)
        .select(
            "source", "source_size", "weight",
            F.when(F.col("capped"), F.col("source_size").cast("double") * most)
            .otherwise((F.col("weight") * F.col("level.left")).cast("double") / F.col("level.weights").cast("double"))
            .alias("target"),
        )
    )


def uniform(key: Column, seed: str) -> Column:
    """A number in (0, 1) from the first 48 bits of md5(key, seed)."""
    bits = F.conv(F.substring(F.md5(F.concat(F.coalesce(key.cast("string"), F.lit("null")), F.lit(f"/{seed}"))), 1, 12), 16, 10).cast("double")
    return (bits + 0.5) / float(1 << 48)


def quality_weight(text: Column) -> Column:
    """Between 1/3 and 1: falls with the share of symbols among all characters."""
    t = F.coalesce(text, F.lit(""))
    symbols = F.length(t) - F.length(F.translate(t, "#*$%&|<>", ""))
    return 1.0 / (1.0 + F.least(F.lit(2.0), 20.0 * symbols / F.greatest(F.length(t), F.lit(1))))


def mix(docs: DataFrame, seed: str = "mix", pattern: tuple[int, ...] = PATTERN, most: int = MOST, buckets: int = BUCKETS, quality: Column | None = None) -> DataFrame:
    """doc_id, source, size, key, source_size, target, epochs, copies (how often the mix takes the document) and taken."""
    weight = quality_weight(F.col("text")) if quality is None else quality
    key = -F.log(uniform(F.col("doc_id"), seed)) / weight
    rows = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), key.alias("key"))
    # exp(-key) is monotone and spreads keys over (0, 1)
    rows = rows.withColumn("bucket", F.least(F.lit(buckets - 1), F.floor((1.0 - F.exp(-F.col("key"))) * buckets)).cast("int"))
    rows = spill(rows)  # texts are read once
    sums = rows.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    shares = targets(sums.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), pattern, most)
    per_source = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    edges = (
        sums.withColumn("before", F.coalesce(F.sum("bucket_size").over(per_source), F.lit(0)))
        .join(shares.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")))
        .drop("s")
        .withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long"))
        .withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
        # state of the bucket: wholly inside the rest, wholly outside, or the one in which it ends
        .withColumn("inside", F.col("before") + F.col("bucket_size") <= F.col("rest"))
        .withColumn("outside", F.col("before") >= F.col("rest"))
        .withColumnsRenamed({"source": "e_source", "bucket": "e_bucket"})
    )
    joined = rows.join(edges, F.col("source").eqNullSafe(F.col("e_source")) & (F.col("bucket") == F.col("e_bucket")))
    cols = ["doc_id", "source", "size", "key", "source_size", "target", "epochs", "copies", "taken"]
    settled = joined.where(F.col("inside") | F.col("outside")).withColumn("copies", F.col("epochs") + F.col("inside").cast("long"))
    within = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    edge = (
        joined.where(~F.col("inside") & ~F.col("outside"))
        .withColumn("at", F.col("before") + F.coalesce(F.sum("size").over(within), F.lit(0)))
        .withColumn("copies", F.col("epochs") + ((F.col("at") < F.col("rest")) & (F.col("at") + F.col("size") / 2 <= F.col("rest"))).cast("long"))
    )
    both = settled.select(*[c for c in cols if c != "taken"]).unionByName(edge.select(*[c for c in cols if c != "taken"]))
    return both.withColumn("taken", F.col("copies") * F.col("size")).select(*cols)


def mixed_documents(docs: DataFrame, broadcast_sources: int = 100_000, **options) -> DataFrame:
    """The documents of the mix with all their columns, each as often as the mix takes it.

    Per source the selection is a cut in the order of (key, doc_id, size), so texts never move: every document is
    compared with its source's cut. The cuts are broadcast while there are at most ``broadcast_sources``.
    """
    seed = options.get("seed", "mix")
    quality = options.get("quality")
    key = -F.log(uniform(F.col("doc_id"), seed)) / (quality_weight(F.col("text")) if quality is None else quality)
    least_id = F.lit(-(1 << 63))
    place = lambda k, size: F.struct(k.alias("key"), F.coalesce("doc_id", least_id).alias("id"), size.alias("size"))
    taken = F.when(F.col("copies") > F.col("epochs"), place(F.col("key"), F.col("size")))
    cuts = mix(docs, **options).groupBy("source").agg(F.min("epochs").alias("__epochs"), F.max(taken).alias("__last"))
    cuts = spill(cuts.withColumnRenamed("source", "__s"))
    keyed = docs.withColumn("__place", place(key, word_count(F.col("text"))))
    if cuts.count() <= broadcast_sources:
        cuts = F.broadcast(cuts)
    joined = keyed.join(cuts, F.col("source").eqNullSafe(F.col("__s")))
    copies = F.col("__epochs") + F.coalesce(F.col("__place") <= F.col("__last"), F.lit(False)).cast("long")
    return joined.where(copies > 0).withColumn("__copy", F.explode(F.sequence(F.lit(1).cast("long"), copies))).select(*docs.columns)
