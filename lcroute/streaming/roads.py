"""Streams around an index: edges from an event log, query serving, weight updates."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from lcroute.operators.query import query_tree

ARC = "u long, v long, w long, label int"


def edge_log(events: DataFrame) -> DataFrame:
    """Events (event_id, ts, user_id, kind) as arcs between consecutive events of a user, as
    they arrive. The state of a user is the last event only, whatever the history."""

    def step(key, frames, state: GroupState):
        last = state.get if state.exists else None
        rows = []
        for row in pd.concat(list(frames)).sort_values(["ts", "event_id"]).itertuples(index=False):
            now = int(pd.Timestamp(row.ts).value // 1_000_000_000)
            if last is not None:
                rows.append((last[0], row.event_id, now - last[1] + 1, last[2]))
            last = (row.event_id, now, int(row.kind))
        if last is not None:
            state.update(last)
        yield pd.DataFrame(rows, columns=["u", "v", "w", "label"])

    source = events.select("user_id", "event_id", "ts", "kind")
    return source.groupBy("user_id").applyInPandasWithState(step, ARC, "event_id long, seconds long, kind int", "append", GroupStateTimeout.NoTimeout)


def serve_queries(queries: DataFrame, ftree: DataFrame, bags: DataFrame, target: str, state: str) -> StreamingQuery:
    """Answer a stream of (qid, s, t, mask) from a static index, a batch climb a micro-batch."""

    def answer(batch: DataFrame, number: int) -> None:
        query_tree(ftree, bags, batch).withColumn("batch", F.lit(number)).write.mode("append").parquet(target)

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", state).trigger(availableNow=True).start()


def overlay_weights(updates: DataFrame, apply: Callable[[DataFrame, int], None], state: str) -> StreamingQuery:
    """A stream of (eid, w, ts) as the latest weight per edge of each micro-batch, handed to
    apply, which rebuilds the subtrees that stale_subtrees names. An extension: keeping an
    index up to date in place is not part of the methods."""

    def latest(batch: DataFrame, number: int) -> None:
        apply(batch.groupBy("eid").agg(F.max_by("w", "ts").alias("w")), number)

    return updates.writeStream.foreachBatch(latest).option("checkpointLocation", state).trigger(availableNow=True).start()


def stale_subtrees(edges: DataFrame, bags: DataFrame, changed: DataFrame) -> DataFrame:
    """(component, subtree) that own a changed edge: the lower-ranked end's subtree. The core
    above them is rebuilt with them, and then what hangs below it."""
    ends = edges.join(changed.select("eid"), "eid", "left_semi").select(F.explode(F.array("u", "v")).alias("v"), "eid")
    placed = ends.join(bags.select("v", "rank", "component", "subtree"), "v")
    return placed.groupBy("eid").agg(F.min(F.struct("rank", "component", "subtree")).alias("low")).select("low.component", "low.subtree").distinct()


def trips(starts: DataFrame, ends: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: a purchase after a click of the same user within a time span.
    Both sides have watermarks, so old state goes."""
    a = starts.withWatermark("ts", "10 minutes").select("user_id", F.col("event_id").alias("start_id"), F.col("ts").alias("start"))
    b = ends.withWatermark("ts", "10 minutes").select(F.col("user_id").alias("u2"), F.col("event_id").alias("end_id"), F.col("ts").alias("end"))
    return a.join(b, F.expr(f"user_id = u2 AND end > start AND end <= start + INTERVAL {within}")).select("user_id", "start_id", "end_id")
