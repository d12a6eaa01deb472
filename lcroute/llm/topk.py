"""Exact top-k by inner product over a pivot-distance index.

Every vector is keyed by its nearest pivot and its distance to it; the distances of a pivot
are cut into rings (annuli). With |q - p| = a and |x - p| = d, the triangle inequality gives
|q - x| >= |a - d| and so q.x <= (|q|^2 + |x|^2 - (a - d)^2) / 2: one bound for a whole ring
from its smallest and largest distance and its largest norm. A query first meets the rings
of the highest bounds until they hold k vectors, which gives a score to beat; after that it
meets exactly the rings whose bound reaches that score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from lcroute.session import discard, materialize, ship_package

PIVOTS = 32
RINGS = 8
SAMPLE = 4096
SAMPLE_BYTES = 64 << 20
UNIT_ROWS = 4096
#: Queries that meet a unit together, and how many of them at a time are held as scores.
QUERY_BLOCK = 4096
QUERY_ROWS = 256


def prepared(vectors: DataFrame, scale: int = 1024) -> DataFrame:
    """vec_id, v (whole numbers): floor(scale * x) of every component. Vectors that are
    null or empty or hold a null or non-finite component take no part."""
    x = F.col("embedding").cast("array<double>")
    finite = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf"))))
    return vectors.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & (F.size("embedding") > 0) & F.coalesce(finite, F.lit(False))).select(
        F.col("vec_id").cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c * F.lit(float(scale))).cast("long")).alias("v")
    )


def _matrix(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1)


def _distances(x: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    square = (x * x).sum(1)[:, None] + (pivots * pivots).sum(1)[None, :] - 2 * (x @ pivots.T)
    return np.sqrt(np.maximum(square, 0))


class Index:
    """Pivots and ring edges fitted on a bounded sample, and the bounds of each ring as
    measured over all rows. Its size is PIVOTS * RINGS, whatever the table."""

    def __init__(self, sample: np.ndarray):
        chosen = [0]
        gap = _distances(sample, sample[:1])[:, 0]
        while len(chosen) < min(PIVOTS, len(sample)) and gap.max() > 0:
            chosen.append(int(gap.argmax()))
            gap = np.minimum(gap, _distances(sample, sample[chosen[-1:]])[:, 0])
        self.pivots = sample[chosen]
        near = _distances(sample, self.pivots)
        owner, closest = near.argmin(1), near.min(1)
        inner = np.linspace(0, 1, RINGS + 1)[1:-1]
        self.edges = np.stack([np.quantile(closest[owner == p], inner) if (owner == p).any() else np.zeros(RINGS - 1) for p in range(len(chosen))])

    def place(self, x: np.ndarray):
        """Ring number, distance and squared norm of each vector."""
        near = _distances(x, self.pivots)
        owner = near.argmin(1)
        d = near[np.arange(len(x)), owner]
        return owner * RINGS + (self.edges[owner] < d[:, None]).sum(1), d, (x * x).sum(1)

    def measure(self, rows) -> None:
        """rows: (ring, count, lowest distance, highest distance, highest squared norm)."""
        self.ring = np.array([r[0] for r in rows], dtype=np.int64)
        self.count = np.array([r[1] for r in rows], dtype=np.int64)
        self.low, self.high, self.norm = (np.array([r[k] for r in rows], dtype=np.float64) for k in (2, 3, 4))

    def bounds(self, q: np.ndarray) -> np.ndarray:
        """Upper bound of the inner product of each query with any vector of each ring."""
        a = _distances(q, self.pivots)[:, self.ring // RINGS]
        slack = 1e-6 * (1 + a)
        gap = np.maximum(0, np.maximum(self.low[None] - a, a - self.high[None]) - slack)
        square = (q * q).sum(1)[:, None] + self.norm[None]
        return (square - gap * gap) / 2 + 1e-6 * (1 + square)


def _best(batch_left: pa.Table, batch_right: pa.Table, k: int) -> pa.Table:
    """The k best rows of a unit for each query of it, ties to smaller ids."""
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])
    if not batch_left.num_rows or not batch_right.num_rows:
        return schema.empty_table()
    ids = batch_right.column("vec_id").to_numpy()
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], _matrix(batch_right.column("v"))[order]
    queries, q = batch_left.column("query_id").to_numpy(), _matrix(batch_left.column("q"))
    out = []
    for low in range(0, len(queries), QUERY_ROWS):
        for query, row in zip(queries[low : low + QUERY_ROWS], _products(q[low : low + QUERY_ROWS], x)):
            other = ids != query
            own_ids, own = ids[other], row[other]
            if len(own) > k:
                least = np.partition(own, len(own) - k)[len(own) - k]
                above, level = np.flatnonzero(own > least), np.flatnonzero(own == least)
                pick = np.concatenate([above, level[: k - len(above)]])
                own_ids, own = own_ids[pick], own[pick]
            out.append((np.full(len(own), query), own_ids, own))
    return pa.table([np.concatenate([o[i] for o in out]) for i in range(3)], schema=schema)


def _products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products as 64-bit numbers; those beyond 64 bits are clipped to them."""
    largest = float(np.abs(x.astype(np.float64)).max()) * float(np.abs(q.astype(np.float64)).max()) * x.shape[1]
    if largest < 2**53:  # floating point is exact, and faster
        return (q.astype(np.float64) @ x.T.astype(np.float64)).astype(np.int64)
    if largest < 2**62:
        return q @ x.T
    whole = q.astype(object) @ x.T.astype(object)
    return np.clip(whole, -(2**63), 2**63 - 1).astype(np.int64)


def _packed(counts: dict[int, int], size: int) -> tuple[dict[int, int], dict[int, int]]:
    """First block and number of blocks of each pivot: a pivot with many queries has blocks of
    its own, neighbours with few share one."""
    first, width, block, held = {}, {}, 0, 0
    for pivot, c in sorted(counts.items()):
        own = -(-c // size)
        if held and held + c > size:
            block, held = block + 1, 0
        first[pivot], width[pivot] = block, own
        block, held = (block, held + c) if own == 1 else (block + own, 0)
    return first, width


def search(vectors: DataFrame, is_query, k: int = 10, scale: int = 1024) -> DataFrame:
    """query_id, rank, vec_id, score: the k rows of highest integer inner product with each
    query row, ties to the smaller vec_id, the query's own row left out.

    is_query is a condition on vec_id. Rows are split into units of one ring (several for a
    ring with many rows); queries form blocks by their nearest pivot, so that a block visits
    few rings, and a unit is copied only to the blocks that visit its ring. A unit meets a
    block as one matrix product. The result is exact: the index only skips rings that can't
    hold a better row. What is shipped grows with rows * queries / QUERY_BLOCK where the rings
    rule nothing out.

    Repeated vec_ids count as rows each (all rows of a query's id are its own); a query id
    with several different vectors asks with the least of them. Vectors of another length
    than the most frequent one (the longest of equally frequent ones) take no part.
    Components beyond 64 bits after scaling are clipped to them, and so are scores. Empty
    tables give no rows; other columns are ignored.
    """
    ship_package(vectors.sparkSession)
    spark = vectors.sparkSession
    rows = materialize(prepared(vectors, scale), "vectors")
    lengths = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).limit(2).collect()
    if not lengths:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    whole = rows
    if len(lengths) > 1:
        rows = rows.where(F.size("v") == lengths[0]["n"])
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(max(PIVOTS, min(SAMPLE, SAMPLE_BYTES // (8 * lengths[0]["n"])))).toArrow()
    index = Index(_matrix(sample.column("v")).astype(np.float64))

    def place(batches):
        for batch in batches:
            if batch.num_rows:
                ring, d, norm = index.place(_matrix(batch.column("v")).astype(np.float64))
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ring, pa.int64()), pa.array(d), pa.array(norm)], names=["vec_id", "v", "ring", "d", "norm"])

    keyed = materialize(rows.mapInArrow(place, "vec_id long, v array<long>, ring long, d double, norm double"), "keyed")
    found = keyed.groupBy("ring").agg(F.count("*"), F.min("d"), F.max("d"), F.max("norm")).collect()
    index.measure(sorted(tuple(r) for r in found))
    total = int(index.count.sum())
    width = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    unit = int(min(UNIT_ROWS, max(64, total // (4 * width))))
    parts = {int(r): -(-int(c) // unit) for r, c in zip(index.ring, index.count)}
    part_of = F.element_at(F.create_map(*[F.lit(x) for rc in parts.items() for x in rc]), F.col("ring"))
    units = keyed.select("ring", F.pmod(F.xxhash64("vec_id"), part_of.cast("long")).alias("part"), "vec_id", "v")
    asking = keyed.where(is_query).groupBy(F.col("vec_id").alias("query_id")).agg(F.min(F.struct("v", "ring")).alias("own"))
    asking = materialize(asking.select("query_id", F.col("own.v").alias("q"), F.expr(f"own.ring div {RINGS}").alias("pivot")), "asking")
    counts = {r[0]: r[1] for r in asking.groupBy("pivot").count().collect()}
    if not counts:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    first, several = _packed(counts, QUERY_BLOCK)
    of_pivot = lambda d: F.element_at(F.create_map(*[F.lit(x) for kv in d.items() for x in kv]), F.col("pivot").cast("int"))
    queries = asking.withColumn("block", of_pivot(first) + F.pmod(F.xxhash64("query_id"), of_pivot(several).cast("long")))

    def visits(limits: bool):
        """(query_id, block, ring) for the first rings of each query, or for the others that
        its score to beat leaves open."""

        def walk(batches):
            for batch in batches:
                for low in range(0, batch.num_rows, 1024):
                    some = batch.slice(low, 1024)
                    bound = index.bounds(_matrix(some.column("q")).astype(np.float64))
                    order = np.argsort(-bound, axis=1, kind="stable")
                    held = np.take_along_axis(np.broadcast_to(index.count, bound.shape), order, axis=1)
                    opening = (np.cumsum(held, axis=1) - held) < k + 1
                    seen = np.zeros(bound.shape, dtype=bool)
                    np.put_along_axis(seen, order, opening, axis=1)
                    if limits:
                        beat = some.column("beat").cast(pa.float64(), safe=False).fill_null(-np.inf).to_numpy(zero_copy_only=False)
                        seen = ~seen & (bound >= beat[:, None])
                    row, col = np.nonzero(seen)
                    yield pa.RecordBatch.from_arrays([some.column("query_id").take(pa.array(row)), some.column("block").take(pa.array(row)), pa.array(index.ring[col])], names=["query_id", "block", "ring"])

        return walk

    def meet(asked: DataFrame) -> DataFrame:
        asked = materialize(asked, "visits")
        spent.append(asked)
        every_part = F.explode(F.sequence(F.lit(0).cast("long"), part_of.cast("long") - 1)).alias("part")
        needed = asked.select(F.col("ring").alias("ring"), F.col("block").alias("for_block")).distinct().select("ring", "for_block", every_part)
        copies = units.join(needed, ["ring", "part"])
        reach = asked.join(queries.select("query_id", "q"), "query_id").select("query_id", "q", "block", "ring", every_part)
        return reach.groupBy("ring", "part", "block").cogroup(copies.groupBy("ring", "part", "for_block")).applyInArrow(lambda a, b: _best(a, b, k), "query_id long, vec_id long, score long")

    def best(scores: DataFrame) -> DataFrame:
        by = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        return scores.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)

    spent: list = []
    shape = "query_id long, block long, ring long"
    near = materialize(best(meet(queries.mapInArrow(visits(False), shape))), "near")
    beat = near.where(F.col("rank") == k).select("query_id", F.col("score").alias("beat"))
    left = queries.join(beat, "query_id", "left").select("query_id", "q", "block", "beat")
    rest = meet(left.mapInArrow(visits(True), shape))
    result = materialize(best(near.select("query_id", "vec_id", "score").union(rest)), "best")
    discard(whole, keyed, asking, near, *spent)
    return result.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
