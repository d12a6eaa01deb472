"""Benchmark decontamination: rare n-gram seeds, then Smith-Waterman alignment of words."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark.sql import DataFrame, functions as F

from lcroute.llm import bytetext
from lcroute.session import materialize, ship_package

SEED_WORDS = 5
#: A gram of an item is a seed unless far more documents hold it than the usual gram of the
#: item and of every run of RARE_RUN grams (fewer where a shorter stretch can score) around it.
RARE_COUNT = 10
RARE_FACTOR = 4
RARE_RUN = 32
MATCH, MISMATCH, GAP = 2, -1, -1
LEAST_SCORE = 0.4
LEAST_WORDS = 8
#: Text of the benchmark that goes to every task at once; its index there takes about six times that.
BLOCK_BYTES = 16 << 20
_TABLE_BITS = 20


class Block:
    """A bounded part of the benchmark: words of its items and an index of their grams."""

    def __init__(self, items: list[tuple[int, str]]):
        self.ids = np.array([i for i, _ in items], dtype=np.int64)
        raw, offsets = bytetext.column_bytes(pa.array([t for _, t in items], pa.string()))
        found = bytetext.words(raw, offsets, "alnum")
        self.words = [found.hashes[a:b] for a, b in zip(found.offsets[:-1], found.offsets[1:])]
        hashes, at = bytetext.grams(found, SEED_WORDS)
        self.gram_item = np.repeat(np.arange(len(items)), np.diff(at))
        self.gram_at = np.arange(len(hashes)) - np.repeat(at[:-1], np.diff(at))
        self.index(hashes, self.gram_item, self.gram_at)

    def index(self, hashes, item, position) -> None:
        self.grams, which = np.unique(hashes, return_inverse=True)
        order = np.argsort(which, kind="stable")
        self.item, self.position = item[order], position[order]
        self.ends = np.searchsorted(which[order], np.arange(len(self.grams) + 1))
        self.near = np.zeros(1 << _TABLE_BITS, dtype=bool)
        self.near[self.grams & np.uint64((1 << _TABLE_BITS) - 1)] = True

    def hits(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions whose gram the block has, and the number of that gram."""
        at = np.flatnonzero(self.near[hashes & np.uint64((1 << _TABLE_BITS) - 1)])
        if not len(at) or not len(self.grams):
            return at[:0], at[:0]
        which = np.minimum(np.searchsorted(self.grams, hashes[at]), len(self.grams) - 1)
        same = self.grams[which] == hashes[at]
        return at[same], which[same]

    def keep_rare(self, counts: np.ndarray) -> None:
        """Drop from the index what is common by the number of documents of each gram. At
        least half of the grams of every run stay, so a stretch that is long enough to score
        keeps seeds however many documents hold it."""
        order = np.lexsort((self.position, self.item))
        n, item = np.repeat(counts, np.diff(self.ends))[order], self.item[order]
        number, first, own = np.unique(item, return_index=True, return_counts=True)
        length = np.array([len(w) for w in self.words], dtype=np.int64)[number]
        least = np.array([least_score(w) for w in length.tolist()])
        size = np.minimum(np.minimum(own, RARE_RUN), np.maximum(1, np.ceil(least / MATCH).astype(np.int64) - SEED_WORDS + 1))
        within = n[np.lexsort((n, item))]
        middle = (within[first + (own - 1) // 2] + within[first + own // 2]) / 2
        allowed = np.repeat(middle, own)
        # Items with runs of one size go together; windows across two items don't count.
        for width in np.unique(size):
            at = np.flatnonzero(np.repeat(size == width, own))
            some, runs = item[at], len(at) - width + 1
            usual = np.zeros(runs)
            for low in range(0, runs, 65536):
                part = slice(low, min(low + 65536, runs) + width - 1)
                usual[low : low + 65536] = np.median(np.lib.stride_tricks.sliding_window_view(n[at[part]], width), axis=1)
            usual[some[:runs] != some[width - 1 :]] = 0
            # A gram lies in up to width runs; the most common of them decides.
            padded = np.pad(usual, width - 1)
            around = padded[: len(at)].copy()
            for shift in range(1, width):
                np.maximum(around, padded[shift : shift + len(at)], out=around)
            allowed[at] = np.maximum(allowed[at], around)
        rare = np.zeros(len(n), dtype=bool)
        rare[order] = n <= np.maximum(RARE_COUNT, RARE_FACTOR * allowed)
        self.index(np.repeat(self.grams, np.diff(self.ends))[rare], self.item[rare], self.position[rare])


def least_score(words: int) -> float:
    """The least alignment score that counts, of an item of so many words."""
    return max(LEAST_SCORE * MATCH * words, MATCH * min(LEAST_WORDS, words))


def align(passage: np.ndarray, item: np.ndarray) -> tuple[int, int]:
    """Best local alignment of two word sequences: its score and the passage word where the
    alignment ends. Rows are vectors; a run of gaps along a row is a running maximum."""
    slope = GAP * np.arange(len(item) + 1)
    above = np.zeros(len(item) + 1, dtype=np.int64)
    best, end = 0, 0
    for i, word in enumerate(passage):
        row = np.zeros_like(above)
        row[1:] = np.maximum(0, np.maximum(above[:-1] + np.where(item == word, MATCH, MISMATCH), above[1:] + GAP))
        row = np.maximum.accumulate(row - slope) + slope
        top = int(row.max())
        if top > best:
            best, end = top, i
        above = row
    return best, end


def matches(block: Block, raw: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int, float, int]]:
    """(text number, item_id, score, end word) of the items that texts hold, the score as a
    part of that of a whole copy."""
    found = bytetext.words(raw, offsets, "alnum")
    hashes, at = bytetext.grams(found, SEED_WORDS)
    position, gram = block.hits(hashes)
    if not len(position):
        return []
    text = np.searchsorted(at, position, "right") - 1
    repeat = np.diff(block.ends)[gram]
    post = np.repeat(block.ends[gram] - np.concatenate([[0], np.cumsum(repeat)[:-1]]), repeat) + np.arange(repeat.sum())
    text, begin = np.repeat(text, repeat), np.repeat(position - at[text], repeat) - block.position[post]
    item = block.item[post]
    order = np.lexsort((begin, item, text))
    text, begin, item = text[order], begin[order], item[order]
    slack = np.array([max(8, len(w) // 2) for w in block.words])[item]
    fresh = np.concatenate([[True], (text[1:] != text[:-1]) | (item[1:] != item[:-1]) | (begin[1:] - begin[:-1] > slack[1:])])
    edges = np.append(np.flatnonzero(fresh), len(text))
    best: dict = {}
    for a, b in zip(edges[:-1], edges[1:]):
        t, i = int(text[a]), int(item[a])
        own = found.hashes[found.offsets[t] : found.offsets[t + 1]]
        words = block.words[i]
        whole = MATCH * len(words)
        if best.get((t, i), (0, 0))[0] == whole:
            continue
        start = int(begin[a])
        if start >= 0 and np.array_equal(own[start : start + len(words)], words):
            best[(t, i)] = (whole, start + len(words) - 1)
            continue
        low = max(0, start - int(slack[a]))
        score, end = align(own[low : int(begin[b - 1]) + len(words) + int(slack[a])], words)
        if score > best.get((t, i), (0, 0))[0]:
            best[(t, i)] = (score, low + end)
    return [(t, int(block.ids[i]), s / (MATCH * len(block.words[i])), e) for (t, i), (s, e) in sorted(best.items()) if s >= least_score(len(block.words[i]))]


def _parts(benchmark: DataFrame) -> tuple[DataFrame, int]:
    """The usable items with the part that each belongs to, and the number of parts of about
    BLOCK_BYTES of text."""
    items = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = -(-size // BLOCK_BYTES)
    return items.withColumn("part", F.pmod(F.xxhash64("item_id", "text"), F.lit(max(1, parts)))), parts


def _blocks(docs: DataFrame, items: DataFrame, parts: int):
    """The benchmark part by part, each with its rare seeds; the driver holds one of them."""
    for p in range(parts):
        rows = items.where(F.col("part") == p).collect()
        block = Block(sorted((r.item_id, r.text) for r in rows))

        def count(batches, block=block):
            total = np.zeros(len(block.grams), dtype=np.int64)
            for batch in batches:
                for piece in bytetext.slices(batch, "text"):
                    raw, offsets = bytetext.column_bytes(piece.column("text"))
                    hashes, at = bytetext.grams(bytetext.words(raw, offsets, "alnum"), SEED_WORDS)
                    position, gram = block.hits(hashes)
                    text = np.searchsorted(at, position, "right") - 1
                    total += np.bincount(np.unique(text.astype(np.int64) * len(block.grams) + gram) % max(1, len(block.grams)), minlength=len(block.grams))
            some = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["gram", "n"])

        found = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(count, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).collect()
        counts = np.zeros(len(block.grams), dtype=np.int64)
        for r in found:
            counts[r.gram] = r.n
        block.keep_rare(counts)
        yield block


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, score, end_word: the benchmark items that documents hold.

    Words are runs of letters and digits, ASCII letters lower-cased, so changes of case and
    punctuation don't hide a copy. A pair needs a shared rare five-word seed (rarity by
    counts over all documents) and then a local alignment of at least LEAST_SCORE of the
    item's own score and LEAST_WORDS words. end_word is the document's word where it ends.

    A benchmark of up to BLOCK_BYTES goes to every task and takes two scans of the documents,
    which are never shuffled; a larger one is matched in blocks of that size, one after the
    other, each with its two scans and its found pairs written. Null or empty texts of either
    side match nothing; items of fewer than five words match only a document with just those
    words; repeated items or documents give a row each; rows with a null doc_id keep it; rows
    with a null item_id are ignored, as are other columns. A task holds one text, its words
    and grams at a time (about 60 bytes a word), or a MB of short ones.
    """
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    schema = "doc_id long, item_id long, score double, end_word long"
    result = source.where("false").select("doc_id", F.lit(0).cast("long").alias("item_id"), F.lit(0.0).alias("score"), F.lit(0).cast("long").alias("end_word"))
    ship_package(docs.sparkSession)
    items, parts = _parts(benchmark)
    for block in _blocks(docs, items, parts):

        def find(batches, block=block):
            for batch in batches:
                for piece in bytetext.slices(batch, "text"):
                    found = matches(block, *bytetext.column_bytes(piece.column("text")))
                    if found:
                        text, item, score, end = zip(*found)
                        yield pa.RecordBatch.from_arrays([piece.column("doc_id").take(pa.array(text)), pa.array(item, pa.int64()), pa.array(score), pa.array(end, pa.int64())], names=["doc_id", "item_id", "score", "end_word"])

        pairs = source.mapInArrow(find, schema)
        result = result.union(pairs if parts == 1 else materialize(pairs, "leaks"))
    return result


def keep_uncontaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that hold no benchmark item, with all their columns. With a benchmark of
    several blocks the digests of the leaking texts are gathered block by block and the
    documents are filtered by them at the end."""
    ship_package(docs.sparkSession)
    items, parts = _parts(benchmark)
    leaks = None
    for block in _blocks(docs, items, parts):

        def leaking(piece, block=block):
            mask = np.zeros(piece.num_rows, dtype=bool)
            mask[[t for t, *_ in matches(block, *bytetext.column_bytes(piece.column("text")))]] = True
            return pa.array(mask)

        if parts == 1:

            def keep(batches):
                for batch in batches:
                    for piece in bytetext.slices(batch, "text"):
                        yield piece.filter(pa.compute.invert(leaking(piece)))

            return docs.mapInArrow(keep, docs.schema)

        def digests(batches, leaking=leaking):
            for batch in batches:
                for piece in bytetext.slices(batch, "text"):
                    yield piece.filter(leaking(piece)).select(["digest"])

        found = docs.select(F.col("text").cast("string").alias("text")).withColumn("digest", F.md5("text")).mapInArrow(digests, "digest string")
        found = materialize(found.distinct(), "leaks")
        leaks = found if leaks is None else leaks.union(found)
    if leaks is None:
        return docs
    return docs.join(leaks.distinct(), F.md5(docs["text"].cast("string")) == leaks["digest"], "left_anti")
