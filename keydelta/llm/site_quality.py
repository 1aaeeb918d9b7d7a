"""Quality classifier with hierarchical empirical Bayes over sites.

A document's own evidence is a logistic model on a dozen measures of its text
(symbols, capitals, repeated words, table marks and so on), fitted by Newton
steps on a bounded sample of labelled rows. Sites say more about sparse or
doubtful documents: the mean evidence of a host is shrunk towards the mean of
everything, and the mean of a path towards its host's posterior, by

    weight = between / (between + within / n)

where both variances are estimated from grouped sums over all documents (method
of moments), so a site of few documents keeps close to its parent and a large
one speaks for itself. A document's final log-odds are its own plus those of its
path's posterior relative to the global mean, where the posterior leaves the
document itself out at both levels, so that its evidence counts once.

Every statistic is a grouped sum, so hosts of any size cost only partial sums;
the sample bound (``sample``) is the only bound. Null or empty text is measured
as an empty text; null hosts and paths are groups of their own; repeated rows
count repeatedly; an empty table gives no rows. Without labels of both kinds the
evidence is 0.5 everywhere.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.llm.common import spill
from keydelta.llm.textvec import slices, tidy, words_of

SAMPLE = 5000
_BYTES = np.arange(256)
_CLASSES = {
    "upper": (_BYTES >= 65) & (_BYTES < 91),
    "lower": ((_BYTES >= 97) & (_BYTES < 123)) | (_BYTES >= 128),
    "digit": (_BYTES >= 48) & (_BYTES < 58),
    "symbol": np.isin(_BYTES, [ord(c) for c in "#*$%&<>@^~_=+\\{}[]"]),
    "bar": _BYTES == ord("|"),
    "stop": np.isin(_BYTES, [ord(c) for c in ".,;:?"]),
    "bang": _BYTES == ord("!"),
    "line": _BYTES == 10,
}
FEATURES = ("log_words", "word_bytes", "distinct", "echo", *_CLASSES)


def features(texts: pa.Array) -> np.ndarray:
    """One row of measures per text."""
    words = words_of(texts)
    counts = np.diff(words.first)
    n = np.maximum(counts, 1)
    text = np.repeat(np.arange(len(counts)), counts)
    data = [(t or "").encode("utf-8", "surrogatepass") for t in texts.to_pylist()]
    size = np.array([len(d) for d in data], np.int64)
    raw = np.frombuffer(b"".join(data), np.uint8)
    of = np.repeat(np.arange(len(data)), size)
    order = np.lexsort((words.hash, text))
    fresh = np.ones(len(order), bool)
    fresh[1:] = (words.hash[order[1:]] != words.hash[order[:-1]]) | (text[order[1:]] != text[order[:-1]])
    echo = np.zeros(len(order), bool)
    echo[1:] = (words.hash[1:] == words.hash[:-1]) & (text[1:] == text[:-1])
    total = np.maximum(size, 1)
    cols = [
        np.log1p(counts), np.minimum(size / n, 40.0),
        np.bincount(text[order[fresh]], minlength=len(counts)) / n, np.bincount(text[echo], minlength=len(counts)) / n,
        *[np.bincount(of, weights=c[raw], minlength=len(counts)) / total for c in _CLASSES.values()],
    ]
    return np.stack(cols, axis=1).astype(np.float64)


@dataclass
class Evidence:
    centre: np.ndarray
    spread: np.ndarray
    weights: np.ndarray  # linear, then squared measures, then the constant

    def _design(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.spread, -6, 6)
        return np.concatenate([z, z * z, np.ones((len(z), 1))], axis=1)

    def logit(self, x: np.ndarray) -> np.ndarray:
        return np.clip(self._design(x) @ self.weights, -8, 8)


def _texts_features(texts: pa.Array) -> np.ndarray:
    return np.concatenate([features(part) for part in slices(texts)] or [np.zeros((0, len(FEATURES)))])


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, ridge: float = 1.0) -> Evidence:
    """Newton steps on at most ``sample`` labelled rows, those of the smallest hashed ids."""
    known = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("quality"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    got = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "quality", "text").toArrow()
    got = got.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    y = np.array(got.column("quality").to_pylist(), np.float64)
    width = len(FEATURES)
    model = Evidence(np.zeros(width), np.ones(width), np.zeros(2 * width + 1))
    if not (y == 1).any() or not (y == 0).any():
        return model
    x = _texts_features(got.column("text").combine_chunks())
    model.centre, model.spread = x.mean(0), x.std(0) + 1e-6
    d = model._design(x)
    penalty = ridge * np.eye(d.shape[1])
    penalty[-1, -1] = 1e-6
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(d @ model.weights, -30, 30)))
        h = d.T @ (d * (p * (1 - p) + 1e-6)[:, None]) + penalty
        move = np.linalg.solve(h, d.T @ (p - y) + penalty @ model.weights)
        model.weights = model.weights - np.clip(move, -2, 2)
    return model


def evidence(docs: DataFrame, model: Evidence, keys: tuple[str, ...], text: str = "text") -> DataFrame:
    """The keys and ``own_logit`` of every whole text."""
    from pyspark.sql import types as T

    slim = docs.select(*keys, F.col(text).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, len(keys)):
                z = model.logit(features(b.column(len(keys))))
                yield pa.RecordBatch.from_arrays([*b.columns[: len(keys)], pa.array(z, pa.float64())], names=[*keys, "own_logit"])

    return slim.mapInArrow(tidy(run), T.StructType([*[slim.schema[k] for k in keys], T.StructField("own_logit", T.DoubleType())]))


def shrink(own: DataFrame, host: str = "host", path: str = "path") -> DataFrame:
    """Add p_doc, p_host, p_path (posterior means) and score to rows with own_logit."""
    p = 1 / (1 + F.exp(-F.col("own_logit")))
    rows = own.withColumn("p_doc", p)
    by_path = spill(rows.groupBy(host, path).agg(F.count("*").alias("n"), F.sum("p_doc").alias("s"), F.sum(F.col("p_doc") * F.col("p_doc")).alias("q")))
    by_host = by_path.groupBy(host).agg(F.sum("n").alias("n"), F.sum("s").alias("s"), F.sum("q").alias("q"))

    def moments(groups: DataFrame, parent) -> tuple[float, float]:
        """(within, between): variance of documents about their group, and of groups about their parent, one row each."""
        mean = F.col("s") / F.col("n")
        got = groups.agg(
            F.sum(F.col("q") - F.col("s") * mean).alias("within"), F.sum("n").alias("n"), F.count("*").alias("groups"),
            F.sum(F.col("n") * (mean - parent) * (mean - parent)).alias("between"), F.sum(F.col("n") * F.col("n")).alias("n2"),
        ).first()
        n, g = float(got["n"] or 0), float(got["groups"])
        if n <= g or g < 2:
            return 1.0, 0.0
        within = max(got["within"], 0.0) / (n - g)
        return max(within, 1e-9), max(0.0, (got["between"] - (g - 1) * within) / max(n - got["n2"] / n, 1e-9))

    total = by_host.agg(F.sum("n").alias("n"), F.sum("s").alias("s")).first()
    centre = float(total["s"]) / float(total["n"]) if total["n"] else 0.5
    within, between = moments(by_host, F.lit(centre))
    pull = lambda w, b, n: F.when(n > 0, F.lit(b) / (F.lit(b) + F.lit(w) / n)).otherwise(0.0)
    mean = lambda total_, n: F.when(n > 0, total_ / n).otherwise(0.0)
    shrunk = lambda parent, w, b, total_, n: parent + pull(w, b, n) * (mean(total_, n) - parent)
    at_host = (within, between)
    hosts = by_host.select(F.col(host).alias("h"), F.col("n").alias("hn"), F.col("s").alias("hs"), shrunk(F.lit(centre), *at_host, F.col("s"), F.col("n")).alias("p_host"))
    paths = by_path.join(hosts, F.col(host).eqNullSafe(F.col("h"))).drop("h")
    at_path = moments(paths, F.col("p_host"))
    paths = paths.select(
        F.col(host).alias("h"), F.col(path).alias("p"), "p_host", shrunk(F.col("p_host"), *at_path, F.col("s"), F.col("n")).alias("p_path"),
        "hn", "hs", F.col("n").alias("pn"), F.col("s").alias("ps"),
    )
    safe = lambda x: F.least(F.greatest(x, F.lit(1e-4)), F.lit(1 - 1e-4))
    logit = lambda x: F.log(safe(x) / (1 - safe(x)))
    joined = rows.join(paths, F.col(host).eqNullSafe(F.col("h")) & F.col(path).eqNullSafe(F.col("p"))).drop("h", "p")
    others = shrunk(F.lit(centre), *at_host, F.col("hs") - F.col("p_doc"), F.col("hn") - 1)
    others = shrunk(others, *at_path, F.col("ps") - F.col("p_doc"), F.col("pn") - 1)
    return joined.withColumn("score", 1 / (1 + F.exp(-(F.col("own_logit") + logit(others) - logit(F.lit(centre)))))).drop("hn", "hs", "pn", "ps")
