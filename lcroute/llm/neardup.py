"""Near-duplicate documents by bottom-k sketches.

One hash function gives every document the set of hashes of its distinct five-word
shingles; the k smallest are its sketch. Inverted lists of retained values tell which
documents overlap, an estimate from the union of two sketches filters, and the exact
Jaccard similarity of the full sets verifies.

How the work stays linear in practice:

* Documents with equal sets are one class, found by a fingerprint and a partial aggregate;
  only a representative takes part in the search.
* Two sets with similarity >= 0.75 share at least MIN_SHARED of K retained values but for
  a chance below 1e-9, so each class is listed only under its rarest K - MIN_SHARED + 1
  values. Passages common to many documents fall out, and no link is lost with them.
* Each list is led by its member with the most shared values. Lists with the same leader
  merge, and so do groups whose leader is listed under a higher one: a family of copies is
  one group or few instead of one group per value.
* A group beyond BLOCK members or BLOCK_SHINGLES is cut into blocks by size class, and pairs
  of blocks are separate units of work. Blocks whose sizes rule out a link never meet.
* A unit emits a spanning forest of its verified links, not the pairs.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from lcroute.llm import bytetext
from lcroute.llm.common import groups
from lcroute.operators.components import components
from lcroute.session import discard, materialize, ship_package

WORDS = 5
K = 48
MIN_SHARED = 16
BLOCK = 64
BLOCKS = 12
LARGEST_BLOCK = 1024
#: Shingles of a block, as expected: a unit of two blocks holds twice that at 8 bytes each.
BLOCK_SHINGLES = 1 << 20
BROADCAST_IDS = 1_000_000
_PAD = np.uint64(0xFFFFFFFFFFFFFFFF)


def document_sets(batch: pa.RecordBatch, n: int = WORDS):
    """Sorted distinct shingle hashes of each text of a batch, piece by piece."""
    for piece in bytetext.slices(batch, "text"):
        raw, offsets = bytetext.column_bytes(piece.column("text"))
        hashes, at = bytetext.grams(bytetext.words(raw, offsets), n)
        yield piece, [np.unique(hashes[a:b]) for a, b in zip(at[:-1], at[1:])]


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in arrays])]).astype(np.int32)
    flat = np.concatenate(arrays) if arrays else np.zeros(0, np.uint64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64)))


def _sketch(batches):
    for batch in batches:
        for piece, sets in document_sets(batch):
            yield pa.RecordBatch.from_arrays(
                [
                    piece.column("doc_id"),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets], pa.binary()),
                    _lists([s[:K] for s in sets]),
                ],
                names=["doc_id", "n_shingles", "print", "sketch"],
            )


def _full_sets(batches):
    for batch in batches:
        for piece, sets in document_sets(batch):
            yield pa.RecordBatch.from_arrays(
                [piece.column("doc_id"), pa.array([s.tobytes() for s in sets], pa.large_binary()).cast(pa.binary())],
                names=["rep", "hashes"],
            )


def _shared_counts(sets: list[np.ndarray], cells: int = 4_000_000) -> np.ndarray:
    """Sizes of all pairwise intersections, by products of incidence matrices that are
    built a range of columns at a time."""
    m = len(sets)
    owner = np.repeat(np.arange(m), [len(s) for s in sets])
    values = np.concatenate(sets)
    order = np.argsort(values, kind="stable")
    values, owner = values[order], owner[order]
    column = np.cumsum(np.concatenate([[True], values[1:] != values[:-1]])) - 1
    often = np.bincount(column)[column] > 1
    column, owner = column[often], owner[often]
    counts = np.zeros((m, m), dtype=np.float32)
    if not len(column):
        return counts.astype(np.int64)
    column = np.cumsum(np.concatenate([[True], column[1:] != column[:-1]])) - 1
    width = max(1, cells // m)
    for low in range(0, int(column[-1]) + 1, width):
        a, b = np.searchsorted(column, [low, low + width])
        grid = np.zeros((m, min(width, int(column[-1]) + 1 - low)), dtype=np.float32)
        grid[owner[a:b], column[a:b] - low] = 1
        counts += grid @ grid.T
    return counts.astype(np.int64)


def _comparable(sizes: np.ndarray) -> np.ndarray:
    """Pairs i < j whose set sizes allow the similarity."""
    low, high = np.minimum.outer(sizes, sizes), np.maximum.outer(sizes, sizes)
    return np.triu(4 * low >= 3 * high, 1)


def union_estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Members of the bottom-K of the union of two sketches that both sketches hold, for
    rows of padded sketches; and how many values that bottom-K has."""
    merged = np.sort(np.concatenate([a, b], axis=1), axis=1)
    again = np.zeros(merged.shape, dtype=bool)
    again[:, 1:] = merged[:, 1:] == merged[:, :-1]
    real = merged != _PAD
    rank = np.cumsum(~again & real, axis=1)
    return np.stack([(again & real & (rank <= K)).sum(axis=1), np.minimum(rank[:, -1], K)])


def _estimate(batches):
    """Members of each unit that have a partner by the union-sketch estimate."""
    for unit in groups(batches, "unit"):
        if unit.num_rows < 2:
            continue
        sizes = unit.column("n_shingles").to_numpy()
        lists = unit.column("sketch").combine_chunks()
        flat, at = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64), lists.offsets.to_numpy() - lists.offsets[0].as_py()
        sets = [flat[x:y] for x, y in zip(at[:-1], at[1:])]
        pairs = np.argwhere(_comparable(sizes) & (3 * _shared_counts(sets) >= np.minimum.outer(*[np.minimum(sizes, K)] * 2)))
        padded = np.full((len(sets), K), _PAD, dtype=np.uint64)
        for row, s in zip(padded, sets):
            row[: len(s)] = s
        chosen = np.zeros(len(sets), dtype=bool)
        for some in np.array_split(pairs, max(1, len(pairs) // 20_000)):
            if len(some):
                common, of = union_estimate(padded[some[:, 0]], padded[some[:, 1]])
                chosen[some[K * common >= MIN_SHARED * of].ravel()] = True
        if chosen.any():
            yield unit.select(["unit", "rep"]).filter(pa.array(chosen)).combine_chunks().to_batches()[0]


def _verify(batches):
    """Spanning forests of the links, with similarities from the full sets."""
    for unit in groups(batches, "unit"):
        if unit.num_rows < 2:
            continue
        reps = unit.column("rep").to_numpy()
        sets = [np.frombuffer(x.as_buffer(), dtype=np.uint64) for x in unit.column("hashes")]
        sizes = np.array([len(s) for s in sets])
        both = _shared_counts(sets)
        linked = _comparable(sizes) & (100 * both >= 75 * (np.add.outer(sizes, sizes) - both))
        linked |= linked.T
        np.fill_diagonal(linked, True)
        lowest = np.argsort(np.argsort(reps, kind="stable"), kind="stable")
        while True:
            spread = np.where(linked, lowest[None, :], len(reps)).min(axis=1)
            if (spread == lowest).all():
                break
            lowest = spread
        root = np.sort(reps)[lowest]
        keep = root != reps
        if keep.any():
            yield pa.RecordBatch.from_arrays([pa.array(reps[keep]), pa.array(root[keep])], names=["a", "b"])


def _memberships(classes: DataFrame) -> DataFrame:
    """(leader, rep, n_shingles): classes grouped through the inverted lists."""
    postings = classes.select("rep", "n_shingles", F.explode("sketch").alias("value"))
    often = postings.groupBy("value").agg(F.count("*").alias("listed")).where("listed > 1")
    retained = F.least(F.col("n_shingles"), F.lit(K))
    own = (
        postings.join(often, "value")
        .groupBy("rep", "n_shingles")
        .agg(F.sort_array(F.collect_list(F.struct("listed", "value"))).alias("shared"))
        .withColumn("room", retained - F.greatest(F.lit(1), F.ceil(retained / 3)) + 1 - (retained - F.size("shared")))
        .where("room > 0")
    )
    listed = own.select(
        "rep", "n_shingles", F.size("shared").alias("weight"), F.explode(F.slice("shared", 1, F.col("room").cast("int"))).alias("s")
    ).select("rep", "n_shingles", "weight", F.col("s.value").alias("value"))
    listed = materialize(listed, "listed")
    leaders = (
        listed.groupBy("value")
        .agg(F.max(F.struct("weight", (-F.col("rep")).alias("back"))).alias("best"), F.count("*").alias("c"))
        .where("c > 1")
        .select("value", (-F.col("best.back")).alias("leader"), F.col("best.weight").alias("rank"))
    )
    leaders = materialize(leaders, "leaders")
    members = materialize(listed.join(leaders, "value").select("leader", "rank", "rep", "n_shingles").distinct(), "members")
    # A leader that is listed under a higher one hands its group over to the highest of them.
    above = members.groupBy("rep").agg(F.max(F.struct("rank", (-F.col("leader")).alias("back"))).alias("best"))
    above = materialize(above.select(F.col("rep").alias("below"), (-F.col("best.back")).alias("above")), "above")
    merged = members.join(above, members.leader == above.below).select(F.col("above").alias("leader"), "rep", "n_shingles").distinct()
    merged = materialize(merged, "members")
    discard(listed, leaders, members, above)
    return merged


def _units(members: DataFrame) -> DataFrame:
    """Assign members to units of work: a small group is one unit, a large one is cut into
    blocks and each pair of blocks of the same or neighbouring size class is one."""
    step = math.log(4 / 3)
    members = members.withColumn("class", F.floor(F.log(F.col("n_shingles").cast("double")) / step))
    cells = members.groupBy("leader", "class").agg(F.count("*").alias("c"), F.sum("n_shingles").alias("s"))
    by_rows = F.ceil(F.col("c") / F.greatest(F.lit(BLOCK), F.least(F.lit(LARGEST_BLOCK), F.ceil(F.col("c") / BLOCKS))))
    by_size = F.least(F.col("c"), F.ceil(F.col("s") / BLOCK_SHINGLES))
    layout = (
        cells.groupBy("leader")
        .agg(
            F.sum("c").alias("all"),
            F.sum("s").alias("shingles"),
            F.map_from_entries(F.collect_list(F.struct("class", F.greatest(by_rows, by_size).alias("n")))).alias("blocks"),
        )
        .where((F.col("all") > 2 * BLOCK) | (F.col("shingles") > 2 * BLOCK_SHINGLES))
        .select("leader", "blocks")
    )
    layout = materialize(layout, "layout")
    placed = members.join(layout, "leader", "left")
    count = lambda shift: F.coalesce(F.try_element_at("blocks", F.col("class") + shift), F.lit(0))
    placed = placed.withColumn("own", F.pmod(F.xxhash64("rep", F.lit("block")), F.greatest(count(0), F.lit(1))))
    name = lambda low, i, kind, j: F.concat_ws(".", low, i, F.lit(kind), j)
    walk = lambda n, f: F.when(n > 0, F.transform(F.sequence(F.lit(0).cast("long"), n.cast("long") - 1), f)).otherwise(F.array().cast("array<string>"))
    units = F.when(F.col("blocks").isNull(), F.array(F.lit("all"))).otherwise(
        F.concat(
            walk(count(0), lambda j: name(F.col("class"), F.least(F.col("own"), j), "=", F.greatest(F.col("own"), j))),
            walk(count(1), lambda j: name(F.col("class"), F.col("own"), "+", j)),
            walk(count(-1), lambda j: name(F.col("class") - 1, j, "+", F.col("own"))),
        )
    )
    return placed.select("rep", F.explode(units).alias("part"), "leader").select(F.concat_ws("/", F.col("leader"), "part").alias("unit"), "rep")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    A document's set holds its distinct five-word shingles (A-Z lower-cased, words split at
    ASCII white space); with fewer words the whole sequence is the one shingle. Documents
    are linked when 100 * intersection >= 75 * union; component_id is the smallest doc_id
    that links reach and kept says whether that is the document's own.

    Null or empty texts have no shingles, are linked with nothing and kept. Rows that repeat
    a doc_id are judged each by its own text. A null doc_id can't name a
    component: it takes no part, component_id is null and kept false. Long texts are
    read whole; a task holds one text with about 40 bytes a word at a time, or a MB of short
    ones. Other columns of the input are ignored; an empty table gives no rows.
    """
    ship_package(docs.sparkSession)
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sketches = materialize(source.mapInArrow(_sketch, "doc_id long, n_shingles long, print binary, sketch array<long>"), "sketches")
    classes = materialize(
        sketches.where("n_shingles > 0 and doc_id is not null")
        .groupBy("print")
        .agg(F.min(F.struct("doc_id", "n_shingles", "sketch")).alias("first"))
        .select("print", F.col("first.doc_id").alias("rep"), "first.n_shingles", "first.sketch"),
        "classes",
    )
    members = _memberships(classes)
    units = materialize(_units(members), "units")
    estimated = (
        units.join(classes.select("rep", "n_shingles", "sketch"), "rep")
        .repartition("unit")
        .sortWithinPartitions("unit")
        .mapInArrow(_estimate, "unit string, rep long")
    )
    candidates = materialize(estimated, "candidates")
    chosen = candidates.select("rep").distinct()
    known = F.broadcast(chosen) if chosen.count() <= BROADCAST_IDS else chosen
    sets = source.join(known, source.doc_id == known.rep, "left_semi").mapInArrow(_full_sets, "rep long, hashes binary")
    links = candidates.join(sets, "rep").repartition("unit").sortWithinPartitions("unit").mapInArrow(_verify, "a long, b long")
    reached = components(links)
    found = materialize(
        classes.select("print", "rep").join(reached, classes.rep == reached.node, "left").select("print", F.coalesce("component", "rep").alias("component")),
        "found",
    )
    discard(members, units, candidates, reached, classes)
    linked = sketches.where("n_shingles > 0 and doc_id is not null").join(found, "print", "left")
    alone = sketches.where("n_shingles = 0 or doc_id is null").withColumn("component", F.col("doc_id"))
    columns = ["doc_id", "n_shingles", F.col("component").alias("component_id"), F.coalesce(F.col("doc_id") == F.col("component"), F.lit(False)).alias("kept")]
    return linked.select(*columns).union(alone.select(*columns))
