"""Approximate nearest neighbours by multi-index hashing over learned, rotated binary codes.

Codes: a bounded, documented sample of vectors is centred and turned by a
rotation learned by alternating projection to signs (iterative quantisation);
a vector's code is the signs of its turned components, all of them, as bits.
Index: codes are cut into substrings of 16 bits, each with its own table from
value to rows. If two codes of s substrings differ in at most r bits, some
substring differs in at most floor(r / s) bits; probing every value of every
substring within that distance therefore finds every code within r. The probes
of a query widen one bit at a time until ``least`` rows lie within the radius
that is covered for certain; these rows are reranked by the cosine of the
original vectors in double precision.

Scale: rows are dealt into blocks of BLOCK_ROWS and queries into blocks of
QUERY_ROWS; a task indexes one block of rows for one block of queries, so its
memory has a bound whatever the tables' sizes. A block gives at most k rows per
query, so what is merged per query grows with the blocks and not with the rows.
``least`` is shared out over the blocks. Equal vectors, however many, are only
rows of their blocks.

Null vectors, zero vectors and those with null or non-finite components take no
part, as query or candidate; nor do rows without id. An empty table gives no rows,
and other columns are ignored. Vectors of different lengths are never compared:
each length has its own codes. Ties go to the smaller id. Repeated rows (same
id) are separate candidates, except that a query never finds its own id.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SUB = 16
SAMPLE = 4000
ROUNDS = 25
ROTATIONS = 2  # learned from different starts; twice the bits tell angles apart better
BLOCK_ROWS = 8192
QUERY_ROWS = 512


def learn(vectors: np.ndarray, seed: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """(mean, rotations side by side) for codes of ROTATIONS bits per component, each rounded up to whole substrings."""
    x = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    mean = x.mean(0)
    x = x - mean
    d = x.shape[1]
    bits = -(-d // SUB) * SUB
    rng = np.random.default_rng(seed)
    turned = []
    for _ in range(ROTATIONS):
        basis = np.linalg.qr(rng.normal(size=(bits, bits)))[0][:d]
        for _ in range(ROUNDS):
            signs = np.where(x @ basis >= 0, 1.0, -1.0)
            u, _, v = np.linalg.svd(x.T @ signs, full_matrices=False)
            basis = u @ v
        turned.append(basis)
    return mean, np.concatenate(turned, axis=1)


def codes(vectors: np.ndarray, mean: np.ndarray, basis: np.ndarray) -> np.ndarray:
    """Rows of uint16 substrings."""
    x = vectors / np.linalg.norm(vectors, axis=1, keepdims=True) - mean
    bits = np.packbits(x @ basis >= 0, axis=1)
    return np.ascontiguousarray(bits).view(np.uint16)


@lru_cache(32)
def flips(distance: int) -> np.ndarray:
    """All masks of a substring with exactly so many bits set."""
    return np.array([sum(1 << b for b in c) for c in combinations(range(SUB), distance)], np.uint16)


class Index:
    """One block: a table per substring as row numbers sorted by value, with where each value begins."""

    def __init__(self, code: np.ndarray):
        self.code = code
        self.order = [np.argsort(code[:, s], kind="stable") for s in range(code.shape[1])]
        self.begin = [np.searchsorted(code[o, s], np.arange((1 << SUB) + 1)) for s, o in enumerate(self.order)]

    def within(self, query: np.ndarray, least: int) -> np.ndarray:
        """Row numbers of every code within the smallest covered radius that holds ``least`` rows (or all rows)."""
        n, subs = self.code.shape
        found = np.zeros(n, bool)
        for distance in range(SUB + 1):
            for s in range(subs):
                values = (query[s] ^ flips(distance)).astype(np.int64)
                a, b = self.begin[s][values], self.begin[s][values + 1]
                if (full := b > a).any():
                    a, size = a[full], (b - a)[full]
                    at = np.arange(size.sum()) + np.repeat(a - (np.cumsum(size) - size), size)
                    found[self.order[s][at]] = True
            rows = np.flatnonzero(found)
            far = np.bitwise_count(self.code[rows] ^ query).sum(axis=1, dtype=np.int64)
            near = rows[far <= subs * (distance + 1) - 1]
            if len(near) >= min(least, n):
                return near
        return np.arange(n)


def clean(df: DataFrame, key: str, vector: str) -> DataFrame:
    """id, v (array<double>), dim of the rows that take part."""
    v = F.col(vector).cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    return (
        df.select(F.col(key).cast("long").alias("id"), v.alias("v"))
        .where(F.col("id").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", bad) & F.exists("v", lambda x: x != 0))
        .withColumn("dim", F.size("v"))
    )


def search(df: DataFrame, is_query, k: int = 5, key: str = "vec_id", vector: str = "embedding", least: int = 500, sample: int = SAMPLE) -> DataFrame:
    """query_id, rank, vec_id, score: each query row's k nearest other rows."""
    rows = clean(df, key, vector)
    spark = df.sparkSession
    models = {}
    asked = is_query(F.col("id"))
    sizes = rows.groupBy("dim").agg(F.count("*").alias("n"), F.count(F.when(asked, 1)).alias("q")).collect()  # one row per length
    for r in sizes:
        got = rows.where(F.col("dim") == r["dim"]).orderBy(F.xxhash64("id"), "id").limit(sample).select("v").toArrow()
        models[r["dim"]] = learn(np.array(got.column("v").to_pylist(), np.float64))
    shared = spark.sparkContext.broadcast(models)  # two small matrices per length
    blocks = {r["dim"]: max(1, -(-r["n"] // BLOCK_ROWS)) for r in sizes}

    def per_length(count: dict[int, int]):
        out = F.lit(1)
        for dim, n in count.items():
            out = F.when(F.col("dim") == dim, n).otherwise(out)
        return out

    n_blocks, n_asks = per_length(blocks), per_length({r["dim"]: max(1, -(-r["q"] // QUERY_ROWS)) for r in sizes})
    dealt = lambda salt, n: F.pmod(F.xxhash64("id", F.lit(salt)), n).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    queries = rows.where(asked).select("dim", every(n_blocks).alias("block"), dealt(2, n_asks).alias("turn"), F.lit(True).alias("asks"), "id", "v")
    items = rows.select("dim", dealt(1, n_blocks).alias("block"), every(n_asks).alias("turn"), F.lit(False).alias("asks"), "id", "v")

    def in_block(batches: Iterator[pa.Table] | pa.Table) -> pa.Table:
        asks = batches.column("asks").to_numpy(zero_copy_only=False)
        dim = batches.column("dim")[0].as_py()
        ids = batches.column("id").to_numpy()
        flat = batches.column("v").combine_chunks()
        x = np.asarray(flat.flatten()).reshape(-1, dim)
        own, theirs = np.flatnonzero(~asks), np.flatnonzero(asks)
        out: list[tuple] = []
        if len(own) and len(theirs):
            mean, basis = shared.value[dim]
            index, some = Index(codes(x[own], mean, basis)), least if blocks[dim] == 1 else min(least, 2 * least // blocks[dim] + 50)
            unit = x / np.linalg.norm(x, axis=1, keepdims=True)
            for q, code in zip(theirs, codes(x[theirs], mean, basis), strict=True):
                near = own[index.within(code, some + 1)]
                near = near[ids[near] != ids[q]]
                if not len(near):
                    near = own[ids[own] != ids[q]]
                rough = unit[near] @ unit[q]
                if len(near) > 4 * k:  # exact scores only for what can be among the first k
                    near = near[rough >= np.partition(rough, -k)[-k] - 1e-9]
                score = x[near] @ x[q] / (np.linalg.norm(x[near], axis=1) * np.linalg.norm(x[q]))
                for i in np.lexsort((ids[near], -score))[:k]:
                    out.append((int(ids[q]), int(ids[near[i]]), float(score[i])))
        cols = list(zip(*out, strict=True)) if out else [[], [], []]
        return pa.table({"query_id": pa.array(cols[0], pa.int64()), "vec_id": pa.array(cols[1], pa.int64()), "score": pa.array(cols[2], pa.float64())})

    found = items.unionByName(queries).groupBy("dim", "block", "turn").applyInArrow(in_block, "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
