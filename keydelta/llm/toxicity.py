"""Toxicity: a convolutional text classifier over hashed word embeddings, trained in numpy.

A word is lower-cased and hashed; its embedding is the sum of rows of three
tables: two for the whole word (so that a rare word that shares one row with a
telling word is still told apart) and one for its first bytes (so that inflected
forms share what they begin with). Filters of widths 1, 2 and 3 slide over the
embeddings, each filter's largest response in a text is kept, and a logistic
layer weighs these. Training starts from smoothed log-odds of the rows and runs
Adam over a bounded sample of labelled rows (``sample``, documented, stratified
by label, weighed back to the population's shares). A held-back fifth of the
sample calibrates the logit (two parameters) and picks a threshold per language.

Inputs of the score are the words alone. Null and empty texts have no words and
get the score of an all-zero pooling. Texts of any length are scored whole, in
slices of a few hundred texts. Without labels every score is the same prior.
Equal texts have equal scores; equal label rows count once (the larger label).
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.llm.textvec import MARKS, slices, tidy, words_of

ROWS = 1 << 16
DIM = 6
WIDTHS = (1, 2, 3)
FILTERS = 6
PREFIX = 6
SAMPLE = {1: 2500, 0: 3500}  # most labelled rows of each label used for training
PRIOR = 0.05


@dataclass
class Model:
    tables: np.ndarray  # 3, ROWS + 1, DIM; the last row, padding, is zero
    conv: list[np.ndarray]  # per width: width, DIM, FILTERS
    conv_bias: np.ndarray  # all filters
    dense: np.ndarray
    bias: float
    scale: float = 1.0
    shift: float = 0.0
    thresholds: dict[str | None, float] = field(default_factory=dict)
    trained: bool = True

    def _embed(self, rows: np.ndarray) -> np.ndarray:
        return self.tables[0][rows[0]] + self.tables[1][rows[1]] + self.tables[2][rows[2]]

    def pool(self, rows: np.ndarray, first: np.ndarray, where: bool = False):
        """Largest response of every filter in each text, and where it is if asked for."""
        x = self._embed(rows)
        n = len(first) - 1
        pooled, at = [], []
        for w, k in zip(WIDTHS, self.conv, strict=True):
            y = x @ k[0]
            for o in range(1, w):
                y[: len(y) - o] += x[o:] @ k[o]
            for o in range(1, w):  # windows that begin here would reach into the next text
                y[first[1:] - o] = -np.inf
            top = np.maximum.reduceat(y, first[:-1], axis=0)
            pooled.append(top)
            if where:
                text = np.repeat(np.arange(n), np.diff(first))
                hit = np.zeros((n, FILTERS), np.int64)
                for f in range(FILTERS):
                    i = np.flatnonzero(y[:, f] == top[text, f])
                    hit[text[i[::-1]], f] = i[::-1]
                at.append(hit)
        out = np.maximum(np.concatenate(pooled, axis=1) + self.conv_bias, 0.0)
        return (out, at) if where else out

    def logits(self, rows: np.ndarray, first: np.ndarray) -> np.ndarray:
        return self.pool(rows, first) @ self.dense + self.bias

    def scores(self, rows: np.ndarray, first: np.ndarray) -> np.ndarray:
        if not self.trained:
            return np.full(len(first) - 1, PRIOR)
        z = self.scale * self.logits(rows, first).astype(np.float64) + self.shift
        return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


def featurise(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Table rows of each text's words, padded behind every text, and where texts begin."""
    words = words_of(texts, MARKS, PREFIX)
    pad = max(WIDTHS)
    counts = np.diff(words.first)
    first = np.concatenate([[0], np.cumsum(counts + pad)])
    rows = np.full((3, first[-1]), ROWS, np.int32)
    place = np.arange(len(words.hash)) + np.repeat(np.arange(len(counts)) * pad, counts)
    low = np.uint64(ROWS - 1)
    rows[0, place], rows[1, place], rows[2, place] = words.hash & low, (words.hash >> np.uint64(32)) & low, words.prefix & low
    return rows, first


def featurise_all(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """featurise, slice by slice: what one slice needs bounds the memory."""
    parts = [featurise(part) for part in slices(texts)]
    first = np.concatenate([[0], np.cumsum(np.concatenate([np.diff(f) for _, f in parts]))])
    return np.concatenate([r for r, _ in parts], axis=1), first


def _take(rows: np.ndarray, first: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    lens = np.diff(first)[which]
    starts = np.cumsum(lens) - lens
    at = np.arange(lens.sum()) + np.repeat(first[which] - starts, lens)
    return rows[:, at], np.concatenate([[0], np.cumsum(lens)])


def train(texts: pa.Array, labels: np.ndarray, weights: np.ndarray, langs: list[str | None], seed: int = 5, epochs: int = 6, batch: int = 64) -> Model:
    rng = np.random.default_rng(seed)
    n = len(labels)
    rows, first = featurise_all(texts)
    order = rng.permutation(n)
    held, fit = order[: n // 5], order[n // 5 :]
    # start: smoothed log-odds of each row being in a text of either label
    tables = rng.normal(0, 0.05, (3, ROWS + 1, DIM)).astype(np.float32)
    text = np.repeat(np.arange(n), np.diff(first))
    in_fit = np.zeros(n, bool)
    in_fit[fit] = True
    used = in_fit[text]
    for t in range(3):
        seen = np.unique(text[used] * (ROWS + 1) + rows[t][used])
        row, y = seen % (ROWS + 1), labels[seen // (ROWS + 1)]
        pos, neg = np.bincount(row[y == 1], minlength=ROWS + 1), np.bincount(row[y == 0], minlength=ROWS + 1)
        np1, nn1 = max(1, labels[fit].sum()), max(1, (labels[fit] == 0).sum())
        tables[t, :, 0] = np.clip(np.log((pos / np1 + 2e-3) / (neg / nn1 + 2e-3)), -2, 4) / (1 if t < 2 else 2)
    tables[:, ROWS] = 0
    conv = [rng.normal(0, 0.1, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    for k in conv:
        k[0, 0] += 0.4
    m = Model(tables, conv, np.full(FILTERS * len(WIDTHS), -0.5, np.float32), rng.normal(0.1, 0.02, FILTERS * len(WIDTHS)).astype(np.float32), -2.0)
    params = [*m.conv, m.conv_bias, m.dense]
    first_m, second_m = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    step, rate, bias_m, bias_v = 0, 0.01, 0.0, 0.0
    for epoch in range(epochs):
        order = rng.permutation(fit)
        for i in range(0, len(order), batch):
            which = order[i : i + batch]
            r, f = _take(rows, first, which)
            out, at = m.pool(r, f, where=True)
            p = 1.0 / (1.0 + np.exp(-np.clip(out @ m.dense + m.bias, -30, 30)))
            g = ((p - labels[which]) * weights[which] / batch).astype(np.float32)
            grads = [np.zeros_like(q) for q in m.conv]
            d_out = np.outer(g, m.dense) * (out > 0)
            for j, w in enumerate(WIDTHS):
                d = d_out[:, j * FILTERS : (j + 1) * FILTERS]
                for o in range(w):
                    place = np.minimum(at[j] + o, r.shape[1] - 1)
                    x = m._embed(r[:, place.ravel()]).reshape(*place.shape, DIM)
                    grads[j][o] = np.einsum("nfd,nf->df", x, d)
                    back = (d[:, :, None] * m.conv[j][o].T[None]).reshape(-1, DIM)
                    for t in range(3):
                        np.add.at(m.tables[t], r[t, place.ravel()], -0.5 * rate * 20 * back)
            m.tables[:, ROWS] = 0
            grads += [d_out.sum(0), out.T @ g]
            step += 1
            for q, gr, a, b in zip(params, grads, first_m, second_m, strict=True):
                a += 0.1 * (gr - a)
                b += 0.001 * (gr * gr - b)
                q -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-7)
            bias_m += 0.1 * (float(g.sum()) - bias_m)
            bias_v += 0.001 * (float(g.sum()) ** 2 - bias_v)
            m.bias -= rate * (bias_m / (1 - 0.9**step)) / (np.sqrt(bias_v / (1 - 0.999**step)) + 1e-7)
        rate *= 0.7
    _calibrate(m, *_take(rows, first, held), labels[held], weights[held], [langs[i] for i in held])
    return m


def _calibrate(m: Model, rows: np.ndarray, first: np.ndarray, labels: np.ndarray, weights: np.ndarray, langs: list[str | None]) -> None:
    """Two-parameter logistic calibration (ridge towards scale 1), then the best F1 threshold of each language."""
    if not len(labels):
        return
    z = m.logits(rows, first).astype(np.float64)
    a, b = 1.0, 0.0
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(a * z + b, -30, 30)))
        r, h = (p - labels) * weights, p * (1 - p) * weights + 1e-9
        grad = np.array([(r * z).sum() + (a - 1), r.sum()])
        hess = np.array([[(h * z * z).sum() + 1, (h * z).sum()], [(h * z).sum(), h.sum() + 1e-6]])
        da, db = np.linalg.solve(hess, grad)
        a, b = max(0.05, a - float(np.clip(da, -1, 1))), b - float(np.clip(db, -2, 2))
    m.scale, m.shift = a, b
    s = m.scores(rows, first)

    def best(which: np.ndarray) -> float:
        grid = np.linspace(0.1, 0.9, 81)
        f1 = [2 * (weights[which] * labels[which] * (s[which] >= t)).sum() / max(1e-9, (weights[which] * ((s[which] >= t) + labels[which])).sum()) for t in grid]
        top = np.flatnonzero(np.array(f1) >= max(f1) - 1e-9)
        return float(grid[top[len(top) // 2]])

    every = np.arange(len(labels))
    m.thresholds[None] = best(every) if labels.any() else 0.5
    for lang in sorted({x for x in langs if x is not None}):
        which = np.array([i for i, x in enumerate(langs) if x == lang])
        if labels[which].sum() >= 10:  # too few: the threshold of all languages
            m.thresholds[lang] = best(which)


def held_out(doc_id) -> F.Column:
    """Documents whose labels take no part in training."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 4 == 2


def _fit_rows(got: pa.Table, counts: dict[int, int]) -> Model:
    """Train on the sample's rows (doc_id, toxic, lang, text), in whatever order they came."""
    got = got.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    y = np.array(got.column("toxic").to_pylist(), np.int64)
    if not (y == 1).any() or not (y == 0).any():
        return _untrained()
    share = {k: counts[k] / (y == k).sum() for k in (0, 1)}
    w = np.where(y == 1, share[1], share[0])
    return train(got.column("text").combine_chunks(), y, w * len(w) / w.sum(), got.column("lang").to_pylist())


def _untrained() -> Model:
    empty = [np.zeros((w, DIM, FILTERS), np.float32) for w in WIDTHS]
    return Model(np.zeros((3, ROWS + 1, DIM), np.float32), empty, np.zeros(FILTERS * len(WIDTHS), np.float32), np.zeros(FILTERS * len(WIDTHS), np.float32), 0.0, trained=False)


def fit(docs: DataFrame, labels: DataFrame, sample: dict[int, int] = SAMPLE) -> Model:
    """Train on at most sample[label] labelled documents, those of the smallest hashed ids.

    One task trains, since the sample and what training takes would stay with the driver; that gets the model alone.
    """
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    chosen = None
    for label, most in sample.items():
        part = known.where(F.col("toxic") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
        chosen = part if chosen is None else chosen.unionByName(part)
    rows = docs.select("doc_id", "text", "lang").join(F.broadcast(chosen), "doc_id")  # bounded by the sample

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := list(batches):
            model = pickle.dumps(_fit_rows(pa.Table.from_batches(got), counts))
            yield pa.RecordBatch.from_arrays([pa.array([model], pa.binary())], names=["model"])

    made = rows.select("doc_id", "toxic", "lang", "text").repartition(1).mapInArrow(tidy(run), "model binary").collect()
    return pickle.loads(made[0]["model"]) if made else _untrained()


def score(docs: DataFrame, model: Model, keys: tuple[str, ...] = ("doc_id",), text: str = "text", out: str = "score") -> DataFrame:
    """The keys and a score of every whole text. The broadcast model has a fixed size (about 5 MB)."""
    from pyspark.sql import types as T

    shared = docs.sparkSession.sparkContext.broadcast(model)
    slim = docs.select(*keys, F.col(text).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for whole in batches:
            for b in slices(whole, len(keys)):
                s = m.scores(*featurise(b.column(len(keys))))
                yield pa.RecordBatch.from_arrays([*b.columns[: len(keys)], pa.array(s, pa.float64())], names=[*keys, out])

    return slim.mapInArrow(tidy(run), T.StructType([*[slim.schema[k] for k in keys], T.StructField(out, T.DoubleType())]))


def threshold(model: Model, lang) -> F.Column:
    """The language's threshold as an expression."""
    default = F.lit(model.thresholds.get(None, 0.5))
    out = default
    for name, t in model.thresholds.items():
        if name is not None:
            out = F.when(lang == name, F.lit(t)).otherwise(out)
    return out
