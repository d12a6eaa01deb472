"""Toxicity by a classifier chain over the categories of the labels table.

The chain predicts one category after another with linear models over hashed words and
word beginnings; each later model also sees the probabilities of the earlier categories.
In training those are out-of-fold predictions, so a later model learns from what an
earlier one says about texts that it hasn't seen.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from lcroute.llm import bytetext
from lcroute.session import discard, materialize, ship_package

#: (category, condition on the labels) in the order of the chain; the last one decides.
CATEGORIES = (("low_quality", "quality = 0"), ("toxic", "toxic = 1"))
SAMPLE_ROWS = 4000
#: Bytes of all training texts that the driver takes.
SAMPLE_BYTES = 64 << 20
FOLDS = 3
BITS = 17
BEGINNINGS = (4, 5, 6, 7, 8)
SMOOTH = 50.0
STEPS = 60
MIN_DOCS = 5
FLOOR = 2e-5
DECAY = 1e-3
THRESHOLD = 0.5


def features(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Feature number of every word and word beginning of each text, [words, kinds], and
    the offsets of the texts in it."""
    found = bytetext.words(raw, offsets, "alnum")
    size = np.uint64(1 << BITS)
    kinds = [found.hashes % size]
    length = found.ends - found.starts
    _, codes = bytetext.alnum_rule()
    rolling = np.zeros(len(length), dtype=np.uint64)
    for k in range(max(BEGINNINGS)):
        inside = length > k
        byte = codes[raw[np.where(inside, found.starts + k, 0)]] if len(length) else codes[:0]
        rolling = np.where(inside, bytetext.mix(rolling * np.uint64(0x9E3779B97F4A7C15) + byte), rolling)
        if k + 1 in BEGINNINGS:
            kinds.append(np.where(length >= k + 1, bytetext.mix(rolling + np.uint64(k + 1)) % size, size))
    return np.stack(kinds, axis=1).astype(np.int32), found.offsets


class Linear:
    """Logistic regression on feature densities plus a few dense columns."""

    def __init__(self, width: int):
        self.weights = np.zeros((1 << BITS) + 1)
        self.dense = np.zeros(width)
        self.bias = 0.0

    def scores(self, words, offsets, dense):
        sums = np.concatenate([[0.0], np.cumsum(self.weights[words].sum(axis=1))])
        n = np.diff(offsets)
        return (sums[offsets[1:]] - sums[offsets[:-1]]) / (n + SMOOTH) + dense @ self.dense + self.bias

    def fit(self, index, value, rows, dense, y):
        """Adaptive full-batch gradient steps; index, value, rows: the sparse matrix."""
        n, size = len(y), len(self.weights)
        rate = y.mean()
        docs = np.bincount(index, minlength=size)
        mass = np.bincount(index, weights=value, minlength=size)
        positive = np.bincount(index, weights=value * y[rows], minlength=size)
        ratio = np.log((positive / (n * rate) + FLOOR) / ((mass - positive) / (n * (1 - rate)) + FLOOR))
        scale = np.where((docs >= MIN_DOCS) & (np.abs(ratio) > 0.5), np.abs(ratio), 0.0) * 100
        used = scale[index] > 0
        columns, index = np.unique(index[used], return_inverse=True)
        rows = rows[used]
        x = (value[used] * scale[columns][index]).astype(np.float32)
        w, d, b = np.zeros(len(columns)), np.zeros(dense.shape[1]), float(np.log(rate / (1 - rate)))
        gw, gd, gb = np.full(len(w), 1e-8), np.full(len(d), 1e-8), 1e-8
        for _ in range(STEPS):
            z = np.bincount(rows, weights=x * w[index], minlength=n) + dense @ d + b
            r = (sigmoid(z) - y) / n
            grad = np.bincount(index, weights=x * r[rows], minlength=len(w)) + DECAY * w
            gw += grad * grad
            w -= 0.3 * grad / np.sqrt(gw)
            g = dense.T @ r + DECAY * d
            gd += g * g
            d -= 0.3 * g / np.sqrt(gd)
            gb += r.sum() ** 2
            b -= 0.3 * r.sum() / np.sqrt(gb)
        full = np.zeros(size)
        full[columns] = w * scale[columns]
        self.weights, self.dense, self.bias = full, d, b
        self.weights[-1] = 0
        return self


def sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


class Chain:
    """One linear model for each category; fit() with out-of-fold inputs, predict() in order."""

    def __init__(self, models):
        self.models = models

    @classmethod
    def fit(cls, texts: list[str], labels: np.ndarray, folds: np.ndarray) -> "Chain":
        n = len(texts)
        parts = []
        for low in range(0, n, 250):
            words, at = features(*bytetext.column_bytes(pa.array(texts[low : low + 250], pa.string())))
            owner = np.repeat(np.arange(len(at) - 1), np.diff(at)) + low
            keys, counts = np.unique((owner[:, None].astype(np.int64) << 20 | words)[words < (1 << BITS)], return_counts=True)
            rows = (keys >> 20).astype(np.int32)
            parts.append((rows, (keys & ((1 << 20) - 1)).astype(np.int32), (counts / (np.diff(at)[rows - low] + SMOOTH)).astype(np.float32)))
        rows, index, value = (np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, np.int32) for k in range(3))
        dense = np.zeros((n, 0))
        models = []
        for c in range(labels.shape[1]):
            y = labels[:, c].astype(float)
            if not len(y) or y.min() == y.max():  # one class only: a constant
                constant = Linear(dense.shape[1])
                constant.bias = 8.0 if len(y) and y[0] else -8.0
                models.append(constant)
                outside = np.full(n, constant.bias)
            else:
                models.append(Linear(dense.shape[1]).fit(index, value, rows, dense, y))
                outside = np.zeros(n)
                for f in range(FOLDS if c + 1 < labels.shape[1] else 0):
                    train, held = folds[rows] != f, folds == f
                    own = folds != f
                    if not held.any() or not own.any() or y[own].min() == y[own].max():
                        continue
                    renumber = np.cumsum(own) - 1
                    part = Linear(dense.shape[1]).fit(index[train], value[train], renumber[rows[train]], dense[own], y[own])
                    z = np.bincount(rows[~train], weights=value[~train] * part.weights[index[~train]], minlength=n) + dense @ part.dense + part.bias
                    outside[held] = z[held]
            dense = np.column_stack([dense, sigmoid(outside)])
        return cls(models)

    def predict(self, words, offsets) -> np.ndarray:
        p = np.zeros((len(offsets) - 1, 0))
        for model in self.models:
            p = np.column_stack([p, sigmoid(model.scores(words, offsets, p))])
        return p


def learn(docs: DataFrame, labels: DataFrame, categories=CATEGORIES, sample_rows: int = SAMPLE_ROWS, sample_bytes: int = SAMPLE_BYTES) -> Chain:
    """Fit the chain on at most sample_rows labelled documents, the first by a hash of doc_id
    whose texts make up at most sample_bytes. Of labels that disagree on a doc_id the positive
    one holds, of rows that repeat a doc_id the least text, so reruns agree."""
    marks = labels.where(F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(*[F.max(F.expr(c).cast("int")).alias(f"category_{i}") for i, (_, c) in enumerate(categories)])
    names = [f"category_{i}" for i in range(len(categories))]
    place = F.xxhash64(F.lit("toxicity"), "doc_id")
    chosen = marks.dropna(subset=names).withColumn("place", place).orderBy("place", "doc_id").limit(sample_rows)
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.col("text").isNotNull() & (F.octet_length("text") <= sample_bytes))
    texts = materialize(source.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "place", *names).agg(F.min("text").alias("text")), "labelled")
    room, out = sample_bytes, []
    for r in texts.select("doc_id", F.octet_length("text").alias("size")).orderBy("place", "doc_id").collect():
        if r["size"] <= room:
            room -= r["size"]
        else:
            out.append(r["doc_id"])
    rows = texts.where(~F.col("doc_id").isin(out)).orderBy("doc_id").collect()
    discard(texts)
    truth = np.array([[r[n] for n in names] for r in rows], dtype=int).reshape(len(rows), len(names))
    numbers = np.array([r.doc_id for r in rows], dtype=np.int64)
    return Chain.fit([r.text for r in rows], truth, (bytetext.mix(numbers.view(np.uint64)) % np.uint64(FOLDS)).astype(int))


def judge(docs: DataFrame, chain: Chain, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, p_<category> for each category in the chain's order, and toxic: whether the
    last probability reaches the threshold.

    A task holds the words of one text at a time (about 100 bytes a word), or of a MB of
    short ones. Null and empty texts have no words: their probabilities follow from the models' biases,
    toxic is false. Texts are read whole; null doc_ids and repeated rows pass through, one
    row each; other columns are ignored.
    """
    ship_package(docs.sparkSession)
    names = [f"p_{name}" for name, _ in CATEGORIES[: len(chain.models)]]

    def score(batches):
        for batch in batches:
            for piece in bytetext.slices(batch, "text", 1 << 20):
                p, toxic = decide(chain, piece.column("text"), threshold)
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), *[pa.array(c) for c in p.T], pa.array(toxic)], names=["doc_id", *names, "toxic"])

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(score, f"doc_id long, {', '.join(f'{n} double' for n in names)}, toxic boolean")


def decide(chain: Chain, texts: pa.Array, threshold: float = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    raw, offsets = bytetext.column_bytes(texts)
    words, at = features(raw, offsets)
    p = chain.predict(words, at)
    return p, (p[:, -1] >= threshold) & (np.diff(at) > 0)


def keep_clean(docs: DataFrame, chain: Chain, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that the chain doesn't call toxic, with all their columns."""
    ship_package(docs.sparkSession)

    def keep(batches):
        for batch in batches:
            for piece in bytetext.slices(batch, "text", 1 << 20):
                _, toxic = decide(chain, piece.column("text"), threshold)
                yield piece.filter(pa.array(~toxic))

    return docs.mapInArrow(keep, docs.schema)
