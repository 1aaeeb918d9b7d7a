"""Exact join of n-gram sets by Jaccard similarity, in the metric space of Jaccard distance.

Documents become sets of hashed word n-grams; equal sets are one node. Nodes at
distance at most eps = 1 - threshold are linked, and the join returns connected
classes.

The companion metric. Linked sets of sizes n and k differ in at most
d = (n + k) (1 - t) / (1 + t) elements. The size of that difference is a metric,
and so is the L1 distance of sketches, which count a set's elements in hashed
buckets; the latter never exceeds the former, so a pair whose sketches are more
than d apart cannot be linked, and the triangle inequality holds for sketches.

Projections. Distances between unrelated documents are all alike, and a window
of twice the threshold spans every cell, so no pivot can part a corpus in the
whole space. In projections it can: element space is cut by hash into more than
d parts, and a linked pair is at distance 0 in at least one of them. There the
cells around pivots need no window: a cell is the set of documents that agree on
the part, named by a token. Sizes fall into bands by powers of two; a document
uses its band's cut, and the next band's if a partner can be there. Since at
most d of its tokens can fail, it announces only the first d + 1 of an order
that all documents share. A part without elements says nothing; a set too small
to have more than d others repeats the cut under other hashes, the last time
with empty parts kept.

Common passages. A passage of many documents makes tokens of very many members.
The order may be any, so tokens that turn out crowded are moved to its end: for
each crowded token among its first d + 1 a document announces one more of those
outside crowds, and the crowded one no longer. Whoever has too few others, near
copies for the most part, keeps as many crowded ones as are lacking and meets the
rest of this kind in the crowds. What a document announces thus never exceeds
d + 1 a cut, however many crowds there are. A bit filter says what is crowded;
what it holds falsely is moved too, by everybody alike, so the order is shared.

Voronoi regions. The least member of a cell is its pivot, and a pivot's region is
everyone who met it. Members near the pivot (sketches first, then sets) are
linked to it; a region that is of one class then is settled. Another one is
joined within: while it is large, several pivots are drawn, members go to the
nearest, and by the triangle inequality a member x of home p has to visit the
cell of q only if S(x, q) <= S(x, p) + 2 d, as a guest; the cells are parted
again under other pivots. Where guests would outnumber members the pivots part
nothing and the region stays whole. What is small or cannot be parted is joined
in blocks: pairs of different classes, not both guests, whose sketches allow a
link come out and are compared exactly on their sets.

Null or empty texts have no elements and are linked with nothing. Rows that share
a doc_id are one document; rows without doc_id get a null class; an empty table
gives no rows, and further columns are ignored. Nothing is capped; what is kept
per task are single documents, blocks, and rows of two or three ids. Bit filters
sent to tasks have a fixed size; what passes them falsely is joined away.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.llm.common import discard, spill
from keydelta.llm.textvec import give_back, mix64, slices, tidy, words_of

LEVELS = 3
SCHEMES = 64  # a token's low bits name its band's cut
ROUNDS = 2  # of moving crowded tokens back
CROWD = 64  # members from which on a cell is a crowd
PIVOTS = 16
DEPTH = 2
BLOCK = 400
BUCKETS = 256
FILTER_BITS = 24


def n_gram_sets(texts: pa.Array, n: int) -> list[np.ndarray]:
    """Sorted distinct n-gram hashes of each text; a text of fewer words is one element."""
    words = words_of(texts)
    h = words.hash
    gram = mix64(h + np.uint64(n))
    for k in range(1, n):
        nxt = np.zeros_like(h)
        nxt[: max(0, len(h) - k)] = h[k:]
        gram = mix64(gram * np.uint64(0x9E3779B97F4A7C15) + nxt)
    out = []
    for a, b in zip(words.first[:-1].tolist(), words.first[1:].tolist(), strict=True):
        if b - a >= n:
            out.append(np.unique(gram[a : b - n + 1]))
        elif b > a:
            short = np.array([b - a], np.uint64)
            for k in range(a, b):
                short = mix64(short * np.uint64(0xD1342543DE82EF95) + h[k : k + 1])
            out.append(short)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


class Bands:
    """Bands of sizes and the cut of each, for a threshold of ``percent``. Band b holds sizes 2**b to 2**(b+1) - 1."""

    def __init__(self, percent: int):
        self.percent = percent

    def of(self, n: int) -> int:
        return n.bit_length() - 1

    def cuts(self, n: int) -> list[int]:
        """Cuts that a set of n elements uses."""
        own = self.of(n)
        return [own, own + 1] if n * 100 // self.percent >= 2 << own else [own]

    def differences(self, n: int, cut: int) -> int:
        """Most elements in which a set of n elements differs from one linked with it under this cut."""
        most = min((2 << cut) - 1, n * 100 // self.percent)
        return (n + most) * (100 - self.percent) // (100 + self.percent)

    def parts(self, cut: int) -> int:
        """More than the differences of the largest sets, and a few for parts that stay empty in small ones."""
        largest = (2 << cut) - 1
        d = self.differences(largest, cut)
        return d + 1 + int(6 * d * math.exp(-largest / (2 * (d + 1))))


@lru_cache(4096)
def _edges(parts: int) -> np.ndarray:
    return np.array([-(-j * (1 << 64) // parts) for j in range(1, parts)], np.uint64)


def tokens(elements: np.ndarray, bands: Bands) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """(announced tokens, those that may take their places, per cut how many crowded tokens make the document depend on crowds).

    Both are in order of cuts. A cut that was repeated under other hashes announces all that it needs and replaces none.
    """
    head, rest, slack = [], [], []
    n = len(elements)
    levels: list[tuple[np.ndarray, np.ndarray]] = []
    for cut in bands.cuts(n):
        parts, differ = bands.parts(cut), bands.differences(n, cut)
        for level in range(LEVELS):
            if len(levels) == level:
                at = elements if level == 0 else np.sort(mix64(elements + np.uint64(level)))
                levels.append((at, np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(at ^ np.uint64(0x5851F42D4C957F2D)))])))
            at, sums = levels[level]
            edge = np.concatenate([[0], np.searchsorted(at, _edges(parts)), [n]])
            name = (np.uint64(cut) << np.uint64(34)) + (np.uint64(level) << np.uint64(32)) + np.arange(parts, dtype=np.uint64)
            all_ = (mix64(sums[edge[1:]] - sums[edge[:-1]] + mix64(name)) & ~np.uint64(SCHEMES - 1)) | np.uint64(cut)
            full = all_[edge[1:] > edge[:-1]]
            if len(full) > differ:
                head.append(full[: differ + 1])
                rest.append(full[differ + 1 :] if level == 0 else full[:0])
                slack.append(len(full) - differ if level == 0 else 0)
                break
            head.append(all_ if level == LEVELS - 1 else full)
        else:
            slack.append(0)
    return np.concatenate(head).view(np.int64), np.concatenate([*rest, np.zeros(0, np.uint64)]).view(np.int64), slack


def _list_array(parts: list[np.ndarray]) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int32)
    flat = np.concatenate(parts) if parts else np.zeros(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64)))


_NO = (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _describe(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """doc_id, n_shingles, set_id (128 bits of the whole set), head, rest, sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bands = Bands(percent)
        for whole in batches:
            for b in slices(whole, 1):
                sets = n_gram_sets(b.column(1), n)
                ids = [mix64(np.array([mix64(s).sum(), mix64(s + np.uint64(9)).sum() + np.uint64(len(s))], np.uint64)).tobytes() for s in sets]
                told = [tokens(s, bands)[:2] if len(s) else _NO for s in sets]
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(ids, pa.binary()), _list_array([t[0] for t in told]),
                     _list_array([t[1] for t in told]), _sketches(sets)],
                    names=["doc_id", "n_shingles", "set_id", "head", "rest", "sketch"],
                )

    return docs.mapInArrow(tidy(run), "doc_id long, n_shingles long, set_id binary, head array<long>, rest array<long>, sketch binary")


def _width(n: int) -> int:
    """Buckets of a sketch: larger sets have more, so that no bucket holds more than a few elements."""
    return BUCKETS << max(0, int(n).bit_length() - 10)


def _sketches(sets: list[np.ndarray]) -> pa.Array:
    """Elements per hashed bucket, a byte each; counts stop at a bound, which keeps the distance a lower one."""
    out = []
    for s in sets:
        width = _width(len(s))
        counts = np.bincount((s >> np.uint64(65 - width.bit_length())).astype(np.int64), minlength=width)
        out.append(np.minimum(counts, 255).astype(np.uint8).tobytes())
    return pa.array(out, pa.binary())


def _folded(sketches: list[bytes], width: int) -> np.ndarray:
    """Sketches as rows of so many buckets: neighbouring buckets of wider ones are added, which keeps distances lower bounds."""
    size = np.array([len(x) for x in sketches], np.int64)
    out = np.zeros((len(sketches), width), np.int32)
    for n in np.unique(size).tolist():
        at = np.flatnonzero(size == n)
        out[at] = np.frombuffer(b"".join([sketches[i] for i in at.tolist()]), np.uint8).reshape(len(at), width, n // width).sum(axis=2, dtype=np.int32)
    return out


# --- bit filters --------------------------------------------------------------------------------------------


def _place(values: np.ndarray) -> np.ndarray:
    return (mix64(values.view(np.uint64)) >> np.uint64(64 - FILTER_BITS)).astype(np.int64)


def _bits(keys: DataFrame) -> np.ndarray:
    """Bit filter of the one long column: ORed per task, then by word; at most 2 ** (FILTER_BITS - 6) rows come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = np.zeros(1 << (FILTER_BITS - 6), np.uint64)
        for b in batches:
            at = _place(b.column(0).to_numpy())
            np.bitwise_or.at(own, at >> 6, np.uint64(1) << (at & 63).astype(np.uint64))
        some = np.flatnonzero(own)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(own[some].view(np.int64))], names=["word", "bits"])

    got = keys.mapInArrow(tidy(run), "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    words = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    words[got.column("word").to_numpy()] = got.column("bits").to_numpy()
    return words.view(np.uint64)


_sent: list = []


def _send(df: DataFrame, bits: np.ndarray):
    _sent.append(df.sparkSession.sparkContext.broadcast(bits))
    return _sent[-1]


def _settle(df: DataFrame) -> DataFrame:
    """Write a frame; the filters sent for it are needed no more, and their copies on every machine go."""
    out = spill(df)
    while _sent:
        _sent.pop().destroy()
    return out


def _in(bits: np.ndarray, values: np.ndarray) -> np.ndarray:
    at = _place(values)
    return ((bits[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)).astype(bool)


def announced(head: pa.ListArray, rest: pa.ListArray, crowds: np.ndarray) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """(tokens, their rows) that rows of tokens announce when those that the filter holds come last in the order, by kind.

    ``kept``: of the head, outside crowds; ``moved``: of the rest, in the place of crowded ones; ``inside``: crowded, for want of others.
    """

    def flat(lists: pa.ListArray) -> tuple[np.ndarray, ...]:
        token = lists.flatten().to_numpy()
        row = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
        return token, row, row * SCHEMES + (token & (SCHEMES - 1)), _in(crowds, token)

    def place(key: np.ndarray, of: np.ndarray) -> np.ndarray:
        before = np.concatenate([[0], np.cumsum(of)])
        return before[:-1] - before[np.searchsorted(key, key)]  # keys ascend

    token, row, key, crowded = flat(head)
    other, other_row, other_key, other_crowded = flat(rest)
    gone = np.bincount(key[crowded], minlength=len(head) * SCHEMES)
    lacking = gone - np.bincount(other_key[~other_crowded], minlength=len(head) * SCHEMES)
    moved = ~other_crowded & (place(other_key, ~other_crowded) < gone[other_key])
    inside = crowded & (place(key, crowded) < lacking[key])
    return {"kept": (token[~crowded], row[~crowded]), "moved": (other[moved], other_row[moved]), "inside": (token[inside], row[inside])}


def _rows(facts: DataFrame, kinds: tuple[str, ...] = (), crowds: np.ndarray | None = None, without: np.ndarray | None = None, regions: np.ndarray | None = None) -> DataFrame:
    """(region, doc) for the tokens of heads, or with a filter of crowds for those announced, of these kinds; no document that the second filter holds, only regions that the third holds."""
    of_crowds, of_docs, of_regions = (None if x is None else _send(facts, x) for x in (crowds, without, regions))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if of_docs is not None:
                b = b.filter(pa.array(~_in(of_docs.value, b.column(0).to_numpy())))
            doc, lists = b.column(0).to_numpy(), b.column(1)
            if of_crowds is None:
                region, row = lists.flatten().to_numpy(), np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
            else:
                told = announced(lists, b.column(2), of_crowds.value)
                region, row = (np.concatenate([told[k][i] for k in kinds]) for i in (0, 1))
            if of_regions is not None:
                keep = _in(of_regions.value, region)
                region, row = region[keep], row[keep]
            yield pa.RecordBatch.from_arrays([pa.array(region), pa.array(doc[row])], names=["region", "doc"])

    return facts.select("doc_id", "head", *(["rest"] if crowds is not None else [])).mapInArrow(tidy(run), "region long, doc long")


def _sets(docs: DataFrame, wanted: DataFrame, n: int) -> DataFrame:
    """doc, elements of at least the wanted documents."""
    shared = _send(docs, _bits(wanted.select("doc")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            kept = whole.filter(pa.array(_in(shared.value, whole.column(0).to_numpy())))
            for b in slices(kept, 1):
                yield pa.RecordBatch.from_arrays([b.column(0), _list_array(n_gram_sets(b.column(1), n))], names=["doc", "elements"])

    return docs.where(F.col("doc_id").isNotNull()).select("doc_id", "text").mapInArrow(tidy(run), "doc long, elements array<long>")


# --- links and classes --------------------------------------------------------------------------------------


def _near(pairs: DataFrame, own: DataFrame, percent: int) -> DataFrame:
    """Those of the pairs (a, b) whose sketches allow a link."""
    left = own.select(F.col("doc").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
    right = own.select(F.col("doc").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
    met = pairs.select("a", "b").join(left, "a").join(right, "b").where((F.col("na") + F.col("nb")) * (100 - percent) >= F.abs(F.col("na") - F.col("nb")) * (100 + percent))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                b = whole.slice(at, 1024)
                n = b.column(2).to_numpy() + b.column(3).to_numpy()
                x, y = b.column(4).to_pylist(), b.column(5).to_pylist()
                width = np.array([min(len(p), len(q)) for p, q in zip(x, y, strict=True)], np.int64)
                far = np.zeros(len(n), np.int64)
                for w in np.unique(width).tolist():
                    of = np.flatnonzero(width == w)
                    far[of] = np.abs(_folded([x[i] for i in of.tolist()], w) - _folded([y[i] for i in of.tolist()], w)).sum(axis=1)
                kept = b.filter(pa.array(far <= n * (100 - percent) // (100 + percent)))
                yield pa.RecordBatch.from_arrays([kept.column(0), kept.column(1)], names=["a", "b"])

    return met.select("a", "b", "na", "nb", "sa", "sb").mapInArrow(tidy(run), "a long, b long")


def _linked(pairs: DataFrame, docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Those of the pairs (a, b) that are linked, by exact sizes of intersection and union."""
    sets = _settle(_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("doc")), n))
    # of rows that share an id, whose texts differ, some two are enough for a link
    left = sets.select(F.col("doc").alias("a"), F.col("elements").alias("xs"))
    right = sets.select(F.col("doc").alias("b"), F.col("elements").alias("ys"))
    met = pairs.join(left, "a").join(right, "b").withColumn("both", F.size(F.array_intersect("xs", "ys")))
    found = spill(met.where(100 * F.col("both") >= percent * (F.size("xs") + F.size("ys") - F.col("both"))).select("a", "b"))
    discard(sets)  # the largest thing that the join writes; the links are written
    return found


def components(links: DataFrame) -> DataFrame:
    """node, comp (least node reachable) of every node in links (a, b), by alternating stars over rows of two ids."""
    edges = spill(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    while not edges.join(edges.select(F.col("v").alias("w")), F.col("u") == F.col("w"), "left_semi").isEmpty() or not edges.groupBy("u").count().where("count > 1").isEmpty():
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        down = spill(large.where("u <> v").distinct())
        least = down.groupBy("u").agg(F.min("v").alias("m"))
        small = down.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = spill(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct())
    # all edges are now (node, least node)
    return edges.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())


# --- regions ------------------------------------------------------------------------------------------------


def _cells(rows: DataFrame) -> DataFrame:
    """region, pivot (least member), size of the cells of several documents; partial sums by task, so no cell is gathered."""
    sums = rows.groupBy("region").agg(F.min("doc").alias("pivot"), F.max("doc").alias("last"), F.count("*").alias("size"))
    return sums.where("pivot < last").drop("last")


def _stars(facts: DataFrame, first: DataFrame) -> DataFrame:
    """(pivot, doc): who met which pivot. Every linked pair of nodes met a common one."""
    # copies of an equal set stay out: a bit filter spares all others the exact test
    copies = facts.join(first, "set_id").where(F.col("doc_id") != F.col("node")).select("doc_id")
    flagged = _bits(copies)
    nodes = _settle(facts.select("doc_id", "set_id").mapInArrow(_only(flagged, facts), "doc_id long, set_id binary").join(first, "set_id").where("doc_id = node").select("node").distinct())

    doubted = facts.select("doc_id", "head", "rest").mapInArrow(_only(flagged, facts), "doc_id long, head array<long>, rest array<long>")
    doubted = _settle(doubted.join(nodes.select(F.col("node").alias("doc_id")), "doc_id", "left_semi"))  # nodes that the filter holds

    def rows(*kinds: str, crowds: np.ndarray | None = None, regions: np.ndarray | None = None) -> DataFrame:
        return _rows(facts, kinds, crowds, flagged, regions).unionByName(_rows(doubted, kinds, crowds, None, regions))

    cells = _settle(_cells(rows()))
    crowds: np.ndarray | None = None
    for _ in range(ROUNDS):
        found = cells.where(F.col("size") > CROWD).select("region")
        now = None if found.isEmpty() else _bits(found)
        if now is None or crowds is not None and np.array_equal(now, crowds):
            break
        crowds = now
        more = _settle(rows("moved", crowds=crowds))
        again = _cells(rows(regions=_bits(more.select("region"))).unionByName(more))
        cells = _settle(cells.unionByName(again).groupBy("region").agg(F.min("pivot").alias("pivot"), F.max("size").alias("size")))
    met = _bits(cells.select("region"))
    if crowds is None:
        return _settle(rows(regions=met).join(cells, "region").where("doc <> pivot").select("pivot", "doc").distinct())
    # who has too few tokens outside crowds meets the others of this kind inside
    inside = _settle(rows("inside", crowds=crowds))
    shared = inside.join(_cells(inside), "region").where("doc <> pivot").select("pivot", "doc")
    calm = rows("kept", "moved", crowds=crowds, regions=met).join(cells, "region").where("doc <> pivot").select("pivot", "doc")
    return _settle(calm.unionByName(shared).distinct())


def _only(bits: np.ndarray, df: DataFrame):
    """Task function that keeps the rows whose first column the filter holds."""
    shared = _send(df, bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(_in(shared.value, b.column(0).to_numpy())))

    return run


def join(docs: DataFrame, n: int = 3, percent: int = 90) -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    facts = spill(_describe(docs, n, percent))
    real = facts.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    first = spill(real.groupBy("set_id").agg(F.min("doc_id").alias("node")))
    stars = _stars(real, first)
    members = spill(real.select("doc_id", "set_id").join(first, "set_id").select("doc_id", "node"))
    own = real.select(F.col("doc_id").alias("doc"), F.col("n_shingles").alias("n"), "sketch")
    pairs = stars.select(F.col("pivot").alias("a"), F.col("doc").alias("b"))
    close = spill(_near(pairs, own, percent).distinct())
    # rows that share an id are one node, whatever their texts
    ties = members.groupBy("doc_id").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo <> hi").select("doc_id")
    ties = members.join(ties, "doc_id", "left_semi").select(F.col("doc_id").alias("a"), F.col("node").alias("b"))
    classes = components(_linked(close, docs, n, percent).unionByName(ties))
    open_ = _unsettled(stars, classes, own)
    if not open_.isEmpty():
        close = spill(_within_regions(_voronoi(open_, percent), percent))
        known = classes.where("node <> comp").select(F.col("node").alias("a"), F.col("comp").alias("b"))
        classes = components(_linked(close, docs, n, percent).unionByName(known))
    named = facts.select("doc_id", "n_shingles", F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("set_id")).alias("set_id"))
    named = named.join(first.withColumnRenamed("node", "least_doc"), "set_id", "left")
    named = named.join(classes.withColumnRenamed("node", "least_doc"), "least_doc", "left")
    return named.select("doc_id", "n_shingles", F.coalesce("comp", "least_doc", "doc_id").alias("component_id"))


def _unsettled(stars: DataFrame, classes: DataFrame, own: DataFrame) -> DataFrame:
    """region, doc, n, sketch, comp: members of the pivots' regions of three documents or more and several classes."""
    members = stars.select(F.col("pivot").alias("region"), "doc").unionByName(stars.select(F.col("pivot").alias("region"), F.col("pivot").alias("doc")).distinct())
    of = members.join(classes, members["doc"] == classes["node"], "left").select("region", "doc", F.coalesce("comp", "doc").alias("comp"))
    several = of.groupBy("region").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("size")).where("lo <> hi AND size > 2").select("region")
    return spill(of.join(several, "region", "left_semi").join(own.dropDuplicates(["doc"]), "doc").select("region", "doc", "n", "sketch", "comp"))


def _voronoi(members: DataFrame, percent: int) -> DataFrame:
    """Large regions parted into cells of the nearest of several pivots. ``guest``: bit r set where round r brought the member as a guest."""
    members = members.withColumn("guest", F.lit(0))
    whole = None  # regions that pivots do not part
    for r in range(DEPTH):
        sizes = spill(members.groupBy("region").agg(F.count("*").alias("size")).where(F.col("size") > BLOCK))
        if sizes.isEmpty():
            break
        large = members.join(sizes.select("region"), "region", "left_semi")
        drawn = large.groupBy("region", F.pmod(F.xxhash64("doc", F.lit(r)), F.lit(PIVOTS)).alias("k")).agg(F.min_by("sketch", F.struct(F.xxhash64("doc", F.lit(r + 99)), "doc")).alias("p"))
        drawn = drawn.groupBy("region").agg(F.collect_list("p").alias("pivots"))  # PIVOTS sketches a region
        told = spill(large.join(drawn, "region").select("region", "doc", "n", "comp", "guest", "sketch", "pivots").mapInArrow(tidy(_assign(percent, r)), "region long, parent long, doc long, n long, comp long, guest int, sketch binary"))
        spread = told.groupBy("parent").agg(F.count("*").alias("rows")).join(sizes, F.col("parent") == F.col("region"))
        useless = spill(spread.where(F.col("rows") > 2 * F.col("size")).select("parent"))
        rest = members.join(sizes.select("region"), "region", "left_anti")
        kept = large.join(useless.withColumnRenamed("parent", "region"), "region", "left_semi").select(*members.columns)
        whole = kept if whole is None else whole.unionByName(kept)
        members = spill(rest.unionByName(told.join(useless, "parent", "left_anti").select(*members.columns)))
    return members if whole is None else members.unionByName(whole)


def _assign(percent: int, r: int):
    """Home and guest cells of members among their region's pivots."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                b = whole.slice(at, 512)
                x = _folded(b.column(5).to_pylist(), BUCKETS)
                region, n = b.column(0).to_numpy(), b.column(2).to_numpy()
                reach = (n + n * 100 // percent) * (100 - percent) // (100 + percent)
                row, cell, home = [], [], []
                pivots = b.column(6)
                for i in range(len(x)):
                    p = _folded(pivots[i].as_py(), BUCKETS)
                    far = np.abs(p - x[i]).sum(axis=1, dtype=np.int64)
                    near = int(far.argmin())
                    goes = np.flatnonzero(far <= far[near] + 2 * reach[i])
                    row += [i] * len(goes)
                    cell += goes.tolist()
                    home += (goes == near).tolist()
                row, cell, home = np.array(row, np.int64), np.array(cell, np.uint64), np.array(home, bool)
                took = b.take(pa.array(row))
                new = mix64(mix64(region[row].view(np.uint64) + np.uint64(r + 1)) + cell).view(np.int64)
                guest = took.column(4).to_numpy() | np.where(home, 0, 1 << r)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(new), pa.array(region[row]), took.column(1), took.column(2), took.column(3), pa.array(guest.astype(np.int32)), took.column(5)],
                    names=["region", "parent", "doc", "n", "comp", "guest", "sketch"],
                )

    return run


def _within_regions(members: DataFrame, percent: int) -> DataFrame:
    """Pairs (a < b) of different classes, not both guests of one round, whose sketches allow a link."""
    sizes = members.groupBy("region").agg(F.count("*").alias("size"))
    blocks = F.ceil(F.col("size") / BLOCK).cast("int")
    sized = members.join(sizes, "region").withColumn("block", F.pmod(F.xxhash64("doc", F.lit(7)), blocks).cast("int"))
    dealt = sized.withColumn("k", F.explode(F.sequence(F.lit(0), blocks - 1)))
    dealt = dealt.select("region", F.least("block", "k").alias("i"), F.greatest("block", "k").alias("j"), "block", "doc", "n", "sketch", "comp", "guest")

    def pairs(t: pa.Table) -> pa.Table:
        try:
            return met(t)
        finally:
            give_back()

    def met(t: pa.Table) -> pa.Table:
        block, doc, n, comp, guest = (t.column(c).to_numpy() for c in ("block", "doc", "n", "comp", "guest"))
        sketch = t.column("sketch").to_pylist()
        order = np.argsort(n, kind="stable")
        block, doc, n, comp, guest = (x[order] for x in (block, doc, n, comp, guest))
        sketch = [sketch[i] for i in order.tolist()]
        same = t.column("i")[0].as_py() == t.column("j")[0].as_py()
        width = np.array([len(x) for x in sketch], np.int64)
        out_a, out_b = [], []
        for w in np.unique(width).tolist():  # sets of one width, and the next, wider ones folded to it: linked sizes are no further apart
            first, last = int(np.searchsorted(width, w)), int(np.searchsorted(width, 2 * w, side="right"))
            rows = _folded(sketch[first:last], w)
            for x in range(first, int(np.searchsorted(width, w, side="right"))):
                stop = int(np.searchsorted(n, int(n[x]) * 100 // percent, side="right"))  # larger sets cannot be linked
                other = np.arange(x + 1, min(stop, last))
                if not same:
                    other = other[block[other] != block[x]]
                other = other[(comp[other] != comp[x]) & (guest[other] & guest[x] == 0)]
                far = np.abs(rows[other - first] - rows[x - first]).sum(axis=1)
                near = doc[other[far <= (n[other] + n[x]) * (100 - percent) // (100 + percent)]]
                out_a.append(np.minimum(near, doc[x]))
                out_b.append(np.maximum(near, doc[x]))
        none = np.zeros(0, np.int64)
        return pa.table({"a": np.concatenate([none, *out_a]), "b": np.concatenate([none, *out_b])})

    return dealt.groupBy("region", "i", "j").applyInArrow(pairs, "a long, b long").where("a < b").distinct()
