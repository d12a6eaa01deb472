"""Language identification by nearest centroid.

Texts become normalised TF-IDF vectors of hashed letter 2- and 3-grams. Each language has
several centroids, found by clustering its training vectors; a text takes the language of
its nearest centroid by cosine and is rejected when even that one is far away.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window, functions as F

from lcroute.llm import bytetext
from lcroute.session import discard, materialize, ship_package

DIMENSIONS = 8192
CENTROIDS = 3
SAMPLE_PER_LANGUAGE = 256
#: Bytes of all training texts that the driver takes, shared evenly by the languages.
SAMPLE_BYTES = 64 << 20
SEGMENT = 1 << 18
UNKNOWN = "und"
#: A text of LONG_LETTERS letters or more is rejected below REJECT_PART of the lowest training
#: similarities of its language. Few letters give a low similarity in any language, so below
#: that SHORT_PART holds.
LONG_LETTERS = 80
REJECT_PART = 0.45
SHORT_PART = 0.15
REJECT_QUANTILE = 0.005
_STATE: dict = {}


def _letters() -> np.ndarray:
    """For each code point whether it is a letter."""
    if "letters" not in _STATE:
        _STATE["letters"] = np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000)
    return _STATE["letters"]


def gram_counts(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Counts of the hashed grams of each text, and its number of letters. Grams cover
    lower-cased letters with one mark for everything between words. Works through segments of
    the joined texts that overlap by a gram, so temporary memory doesn't grow with a text."""
    lowered = [(t or "").lower() for t in texts]
    size = np.array([len(t) for t in lowered], dtype=np.int64)
    ends = np.cumsum(size + 2)
    joined = "\n" + "\n\n".join(lowered) + "\n"
    counts = np.zeros(len(texts) * DIMENSIONS)
    letters = np.zeros(len(texts), dtype=np.int64)
    width = np.uint64(DIMENSIONS)
    for low in range(0, len(joined) - 2, SEGMENT):
        code = np.frombuffer(joined[low : low + SEGMENT + 2].encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        c = np.where(_letters()[code], code, 0).astype(np.uint64)
        a, b, d = c[:-2], c[1:-1], c[2:]
        inside = np.flatnonzero(b > 0)
        a, b, d = a[inside], b[inside], d[inside]
        who = np.searchsorted(ends, inside + low + 1, "right")
        first, last = (int(who[0]), int(who[-1])) if len(who) else (0, -1)
        three = bytetext.mix((a << np.uint64(42)) ^ (b << np.uint64(21)) ^ d)
        two = bytetext.mix((b << np.uint64(21)) ^ d ^ np.uint64(1 << 63))
        at = (who - first) * DIMENSIONS
        keys = np.concatenate([at + (three % width).astype(np.int64), at + (two % width).astype(np.int64)])
        part = slice(first * DIMENSIONS, (last + 1) * DIMENSIONS)
        counts[part] += np.bincount(keys, minlength=(last - first + 1) * DIMENSIONS)
        letters += np.bincount(who, minlength=len(texts))
    return counts.reshape(len(texts), DIMENSIONS).astype(np.float32), letters


def unit_rows(x: np.ndarray) -> np.ndarray:
    length = np.sqrt((x * x).sum(axis=1, keepdims=True))
    return x / np.where(length > 0, length, 1)


def clustered(x: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """Centroids of spherical k-means, started from rows far from each other."""
    centre = unit_rows(x.mean(axis=0, keepdims=True))
    start = [int((x @ centre[0]).argmin())]
    near = x @ x[start[0]]
    while len(start) < min(k, len(x)):
        start.append(int(near.argmin()))
        near = np.maximum(near, x @ x[start[-1]])
    centres = x[start]
    for _ in range(rounds):
        own = (x @ centres.T).argmax(axis=1)
        centres = unit_rows(np.stack([x[own == j].mean(axis=0) if (own == j).any() else centres[j] for j in range(len(centres))]))
    return centres


class Model:
    """Centroids of each language and the low end of its training similarities."""

    def __init__(self, languages, centroids, owner, idf, least):
        self.languages, self.centroids, self.owner, self.idf, self.least = languages, centroids, owner, idf, least

    @classmethod
    def fit(cls, texts: list[str], langs: list[str]) -> "Model":
        order = sorted(set(langs))
        per = {l: [t for t, x in zip(texts, langs) if x == l] for l in order}
        seen, n = np.zeros(DIMENSIONS), 0
        for group in per.values():
            for i in range(0, len(group), 64):
                counts, _ = gram_counts(group[i : i + 64])
                seen += (counts > 0).sum(axis=0)
                n += len(counts)
        model = cls(order, np.zeros((0, DIMENSIONS), np.float32), np.zeros(0, int), np.log((1 + n) / (1 + seen)).astype(np.float32) + 1, None)
        centroids, owner, least = [], [], []
        for i, language in enumerate(order):
            group = per[language]
            parts = [model.vectors(group[j : j + 64]) for j in range(0, len(group), 64)]
            x, letters = np.concatenate([v[n > 0] for v, n in parts]), np.concatenate([n[n > 0] for _, n in parts])
            if not len(x):
                least.append(0.0)
                continue
            found = clustered(x, CENTROIDS)
            centroids.append(found)
            owner += [i] * len(found)
            near = (x @ found.T).max(axis=1)
            long_ones = letters >= LONG_LETTERS
            least.append(float(np.quantile(near[long_ones] if long_ones.any() else near, REJECT_QUANTILE)))
        if centroids:
            model.centroids, model.owner = np.concatenate(centroids).astype(np.float32), np.array(owner)
        model.least = np.array(least)
        return model

    def vectors(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        counts, letters = gram_counts(texts)
        return unit_rows(np.log1p(counts) * self.idf), letters

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, similarity and whether the text is rejected."""
        x, letters = self.vectors(texts)
        has = letters > 0
        if not len(self.centroids):
            return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
        like = x @ self.centroids.T
        best = self.owner[like.argmax(axis=1)]
        score = np.where(has, np.clip(like.max(axis=1).astype(np.float64), 0, 1), 0.0)
        return [self.languages[b] if h else UNKNOWN for b, h in zip(best, has)], score, ~has | (score < self.least[best] * np.where(letters >= LONG_LETTERS, REJECT_PART, SHORT_PART))


def held_out_rows() -> Column:
    """Rows that no model learns from: crc32 of doc_id as text leaves 1 modulo 3."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))


def learn(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE, sample_bytes: int = SAMPLE_BYTES) -> Model:
    """Fit on at most per_language labelled rows of each language, the first by a hash of
    doc_id among the rows that aren't held out and whose texts fit in the language's share of
    sample_bytes. Rows that tie in doc_id are taken in the order of their texts, so the same
    table gives the same model."""
    usable = ~held_out_rows() & F.col("doc_id").isNotNull() & F.col("lang").isNotNull()
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
    counts = {r[0]: r[1] for r in source.where(usable & F.col("text").isNotNull()).groupBy("lang").count().collect()}
    if not counts:
        return Model.fit([], [])
    share = sample_bytes // len(counts)
    place = F.shiftrightunsigned(F.xxhash64(F.lit("langid"), "doc_id"), 33).cast("double") / F.lit(float(1 << 31))
    part = F.element_at(F.create_map(*[F.lit(v) for l, c in counts.items() for v in (l, min(1.0, 2.0 * per_language / c))]), F.col("lang"))
    drawn = source.where(usable & F.col("text").isNotNull() & (F.octet_length("text") <= share)).where(place < part)
    drawn = materialize(drawn.select("lang", place.alias("place"), "doc_id", "text", F.octet_length("text").cast("long").alias("size")), "drawn")
    order = Window.partitionBy("lang").orderBy("place", "doc_id", "text")
    ranked = drawn.withColumn("nth", F.row_number().over(order)).withColumn("bytes", F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    rows = ranked.where((F.col("nth") <= per_language) & (F.col("bytes") <= share)).select("lang", "nth", "text").orderBy("lang", "nth").collect()
    discard(drawn)
    return Model.fit([r.text for r in rows], [r.lang for r in rows])


def _blocks(batch: pa.RecordBatch, column: str):
    """Pieces of a batch with at most 64 texts of about a MB together."""
    for piece in bytetext.slices(batch, column, 1 << 20):
        for i in range(0, piece.num_rows, 64):
            yield piece.slice(i, 64)


def identify(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected of every document's whole text.

    lang_pred is a learned language, or `und` where the text is null or has no letter; score
    is the cosine to the nearest centroid, clipped to 0..1 (0 for `und`). Ties go to the
    smaller language. Prediction looks at the text alone. Rows with a null doc_id are never
    held out nor learned from; repeated rows count each; without labelled rows every text is
    `und`; other columns are ignored. Long texts go through segments; a task holds one text
    (its string twice) or a MB of short ones, and the counts of 64.
    """
    ship_package(docs.sparkSession)
    model = model or learn(docs)

    def judge(batches):
        for batch in batches:
            for piece in _blocks(batch, "text"):
                lang, score, rejected = model.predict(piece.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays(
                    [piece.column("doc_id"), piece.column("held_out"), pa.array(lang, pa.string()), pa.array(score), pa.array(rejected)],
                    names=["doc_id", "held_out", "lang_pred", "score", "rejected"],
                )

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out_rows().alias("held_out"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(judge, "doc_id long, held_out boolean, lang_pred string, score double, rejected boolean")


def keep_identified(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """The documents that identification doesn't reject, with all their columns."""
    ship_package(docs.sparkSession)
    model = model or learn(docs)

    def keep(batches):
        for batch in batches:
            for piece in _blocks(batch, "text"):
                _, _, rejected = model.predict(piece.column("text").to_pylist())
                yield piece.filter(pc.invert(pa.array(rejected)))

    return docs.mapInArrow(keep, docs.schema)
