"""Chat formatting as a prefix tree.

Every turn becomes one node: a head that names the role, the escaped text, a
tail. Conversations that begin with the same turns share those nodes. The tree
is emitted once, depth first, as one stream of characters; a node carries where
it stands in the stream, the position ids it covers (its place within its own
conversation, not in the stream), and the stream intervals of its ancestors,
which are exactly what its characters may attend to besides their own node.
A conversation is then the list of its nodes' intervals.

How it is built: a node's name is a digest of the turns from the root to it, so
equal prefixes meet by name. Equal conversations are merged first. Sorting the
distinct paths by their chained digests puts every subtree in one run, which is
depth-first order; the first path of a run owns the shared nodes. Ownership,
lengths and stream offsets come from grouped sums over rows of (path, depth), so
no first turn, however common, has to fit in one task. One conversation's turns
are the only thing gathered in a row.

Escaping: an exclamation mark is put after the first character of anything that
begins like a control string, of this template or of common others; strings that
already hold such marks get one more, so removing one restores the text.

Defined cases: null text is empty, null role is the empty role; turns are
ordered by turn (nulls first), then role, then text, and repeated turns count as
turns; a row without conv_id belongs to no other row and is a conversation of one
turn. An empty table gives empty frames; other columns are ignored. Characters
stand for tokens: whoever tokenises maps the intervals.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keydelta.llm.common import spill

HEAD_OPEN, HEAD_CLOSE, TAIL = "<|turn:", "|>", "<|done|>"
LEARNED_ROLE = "assistant"

# What control strings begin with ("<|", "<s>", "</s>", "[INST]", "[/INST]").
_ESCAPE = re.compile(r"<(!*)(?=\||/?s>)|\[(!*)(?=/?INST\])")
_UNESCAPE = re.compile(r"<!(!*)(?=\||/?s>)|\[!(!*)(?=/?INST\])")
_NODE = re.compile(r"<\|turn:([^|]*)\|>(.*)<\|done\|>", re.S)


def escape(text: str) -> str:
    return _ESCAPE.sub(lambda m: m[0][0] + "!" + m[0][1:], text)


def unescape(text: str) -> str:
    return _UNESCAPE.sub(lambda m: m[0][0] + m[0][2:], text)


def _role_out(role: str) -> str:
    return re.sub(r"[%|]", lambda m: f"%{ord(m[0]):02x}", role)


def _role_in(role: str) -> str:
    return re.sub(r"%([0-9a-f]{2})", lambda m: chr(int(m[1], 16)), role)


def render(role: str | None, text: str | None) -> str:
    return f"{HEAD_OPEN}{_role_out(role or '')}{HEAD_CLOSE}{escape(text or '')}{TAIL}"


def parse(node: str) -> tuple[str, str]:
    """(role, text) of a rendered turn."""
    m = _NODE.fullmatch(node)
    if m is None:
        raise ValueError("not a rendered turn")
    return _role_in(m[1]), unescape(m[2])


@dataclass(frozen=True)
class ChatTree:
    """members: conv_id, leaf. paths: leaf, rank, node_ids, starts, ends (stream intervals along the path).
    nodes: node_id, parent_id, depth, emit_start, emit_end, pos_start, loss_start, loss_end, ancestors, formatted."""

    members: DataFrame
    paths: DataFrame
    nodes: DataFrame


def _chains(pdf_iter: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Chained digests of each conversation's turns, the leaf's name and the sort key."""
    for pdf in pdf_iter:
        ids, leaves, keys = [], [], []
        for turns in pdf["turns"]:
            at, chain = b"", []
            for t in turns:
                role, text = (t["role"] or "").encode(), (t["text"] or "").encode()
                at = hashlib.sha256(at + len(role).to_bytes(4, "big") + role + text).digest()[:16]
                chain.append(at)
            ids.append(chain)
            leaves.append(chain[-1])
            keys.append(b"".join(x[:8] for x in chain))
        yield pd.DataFrame({"conv_id": pdf["conv_id"], "leaf": leaves, "sort_key": keys, "node_ids": ids, "turns": pdf["turns"]})


def build(conversations: DataFrame) -> ChatTree:
    one = F.struct(F.col("turn").cast("long").alias("turn"), "role", "text")
    lone = conversations.where(F.col("conv_id").isNull()).select("conv_id", F.array(one).alias("turns"))
    turns = conversations.where(F.col("conv_id").isNotNull()).groupBy("conv_id").agg(F.array_sort(F.collect_list(one)).alias("turns")).unionByName(lone)
    turns = turns.select("conv_id", F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))
    chained = spill(turns.mapInPandas(_chains, "conv_id long, leaf binary, sort_key binary, node_ids array<binary>, turns array<struct<role:string,text:string>>"))
    members = chained.select("conv_id", "leaf")
    # one conversation of each path stands for all copies: the first of a partial aggregate, so copies are never gathered
    distinct = chained.groupBy("leaf", "sort_key").agg(F.first(F.struct("node_ids", "turns")).alias("it")).select("leaf", "sort_key", "it.node_ids", "it.turns")
    distinct = distinct.repartitionByRange("sort_key").sortWithinPartitions("sort_key")
    ranked = spill(distinct.select("leaf", F.monotonically_increasing_id().alias("rank"), "node_ids", "turns"))
    steps = ranked.select("rank", F.posexplode("node_ids").alias("depth", "node_id"))
    owned = steps.groupBy("node_id").agg(F.min("rank").alias("rank")).groupBy("rank").agg(F.count("*").cast("int").alias("n_own"))
    render_udf = F.pandas_udf(lambda r, t: pd.Series([render(a, b) for a, b in zip(r, t, strict=True)]), "string")
    own = ranked.join(owned, "rank").withColumn("n_shared", F.size("node_ids") - F.col("n_own"))
    emitted = (
        own.select("rank", "n_shared", F.posexplode(F.arrays_zip("node_ids", "turns")).alias("depth", "at"), "node_ids")
        .where(F.col("depth") >= F.col("n_shared"))
        .select("rank", "depth", F.col("at.node_ids").alias("node_id"), F.get("node_ids", F.col("depth") - 1).alias("parent_id"),
                F.coalesce("at.turns.role", F.lit("")).alias("role"), render_udf("at.turns.role", "at.turns.text").alias("formatted"))
        .withColumn("len", F.length("formatted").cast("long"))
    )
    emitted = spill(emitted)
    # stream offsets: sums per path, running sums within a slice of the order (rank >> 33), sums of slices before
    sizes = emitted.groupBy("rank").agg(F.sum("len").alias("len")).withColumn("slice", F.shiftright("rank", 33))
    slices = sizes.groupBy("slice").agg(F.sum("len").alias("slice_len"))  # one row per partition of the sort
    before = Window.orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    slices = slices.withColumn("base", F.coalesce(F.sum("slice_len").over(before), F.lit(0))).drop("slice_len")
    inside = Window.partitionBy("slice").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.join(slices, "slice").select("rank", (F.col("base") + F.coalesce(F.sum("len").over(inside), F.lit(0))).alias("offset"))
    down = Window.partitionBy("rank").orderBy("depth").rowsBetween(Window.unboundedPreceding, -1)
    placed = emitted.join(sizes, "rank").withColumn("emit_start", F.col("offset") + F.coalesce(F.sum("len").over(down), F.lit(0)))
    placed = spill(placed.withColumn("emit_end", F.col("emit_start") + F.col("len")).drop("offset"))
    # intervals along every path, its own nodes and the shared ones
    along = steps.join(placed.select("node_id", "emit_start", "emit_end"), "node_id").groupBy("rank").agg(
        F.array_sort(F.collect_list(F.struct("depth", "emit_start", "emit_end"))).alias("steps")
    )
    paths = spill(ranked.drop("turns").join(along, "rank"))
    # a node's ancestors are the shared ones, merged once per path, and the run of the path's own nodes above it
    shared = paths.join(owned, "rank").withColumn("n_shared", F.size("node_ids") - F.col("n_own"))
    shared = shared.select("rank", "n_shared", _merged(F.slice("steps", F.lit(1), F.col("n_shared"))).alias("above"), F.get("steps", F.col("n_shared"))["emit_start"].alias("run_start"))
    nodes = placed.join(shared, "rank").select(
        "node_id", "parent_id", "depth", "emit_start", "emit_end", "role", "formatted",
        F.when(F.col("depth") == F.col("n_shared"), F.col("above")).otherwise(_with_run(F.col("above"), F.col("run_start"), F.col("emit_start"))).alias("ancestors"),
    )
    pos = F.aggregate("ancestors", F.lit(0).cast("long"), lambda acc, x: acc + x["end"] - x["start"])
    learned = F.col("role") == LEARNED_ROLE
    head = F.length(F.lit(HEAD_OPEN + HEAD_CLOSE)) + len(LEARNED_ROLE)
    nodes = nodes.withColumn("pos_start", pos).withColumns({
        "loss_start": F.when(learned, F.col("emit_start") + head),
        "loss_end": F.when(learned, F.col("emit_end") - len(TAIL)),
    })
    return ChatTree(members, paths.select("leaf", "rank", "node_ids", "steps"), nodes)


def _merged(steps):
    """Stream intervals with neighbours joined: a run of turns that only this branch has is one interval."""
    empty = F.array().cast("array<struct<start:bigint,end:bigint>>")

    def push(acc, x):
        last = F.element_at(acc, -1)
        one = F.array(F.struct(x["emit_start"].alias("start"), x["emit_end"].alias("end")))
        longer = F.array(F.struct(last["start"].alias("start"), x["emit_end"].alias("end")))
        joins = (F.size(acc) > 0) & (F.get(acc, F.size(acc) - 1)["end"] == x["emit_start"])
        return F.when(joins, F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), longer)).otherwise(F.concat(acc, one))

    return F.aggregate(steps, empty, push)


def _with_run(above, start, end):
    """Merged intervals followed by one more, joined with the last if they touch."""
    last = F.get(above, F.size(above) - 1)
    one = lambda a: F.array(F.struct(a.cast("long").alias("start"), end.cast("long").alias("end")))
    joined = F.concat(F.slice(above, F.lit(1), F.size(above) - 1), one(last["start"]))
    return F.when((F.size(above) > 0) & (last["end"] == start), joined).otherwise(F.concat(above, one(start)))


def read_back(tree: ChatTree) -> DataFrame:
    """leaf, parts: the emitted pieces along every path, gathered by stream intervals alone, in position order."""
    wanted = tree.paths.select("rank", "leaf", F.posexplode("steps").alias("depth", "at")).select("leaf", "depth", F.col("at.emit_start").alias("emit_start"), F.col("at.emit_end").alias("emit_end"))
    pieces = tree.nodes.select("emit_start", "emit_end", "formatted", "loss_start", "loss_end")
    return wanted.join(pieces, ["emit_start", "emit_end"]).groupBy("leaf").agg(
        F.array_sort(F.collect_list(F.struct("depth", "formatted", (F.col("loss_start") - F.col("emit_start")).alias("loss_from"), (F.col("loss_end") - F.col("emit_start")).alias("loss_to")))).alias("parts")
    )
