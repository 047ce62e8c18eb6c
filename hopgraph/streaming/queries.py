"""Streaming forms: arrivals that become batches, growing graphs, windows, watermarks, stateful reach."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from hopgraph.model import PropertyGraph
from hopgraph.operators import concurrent, ingest, partition
from hopgraph.session import stage


def arrivals_per_window(events: DataFrame, size: str, slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(start, event_type, n) of tumbling, or with `slide` sliding, windows. On a stream, rows later than `late` are
    dropped once their window is closed, and counted by `late_rows`."""
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions_per_user(events: DataFrame, gap: str, late: str = "10 minutes") -> DataFrame:
    """(user_id, start, n) of sessions that a pause of `gap` ends."""
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def once_each(events: DataFrame, key: str = "event_id", late: str = "10 minutes") -> DataFrame:
    """Events without repeats of a key that come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])


def with_properties(arrivals: DataFrame, vertices: DataFrame, key: str = "v") -> DataFrame:
    """Arriving queries with their source's properties: a stream joined with a table."""
    return arrivals.join(vertices, arrivals[key] == vertices["id"], "left").drop("id")


def followed_within(queries: DataFrame, events: DataFrame, limit: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(qid, event_id): a user's events that follow a query within `limit`; both sides may be streams, and state is
    dropped once the watermark has passed."""
    q = queries.withWatermark("asked", late) if queries.isStreaming else queries
    e = events.withWatermark("ts", late) if events.isStreaming else events
    near = (F.col("e.ts") >= F.col("q.asked")) & (F.col("e.ts") <= F.col("q.asked") + F.expr(f"INTERVAL {limit}"))
    return q.alias("q").join(e.alias("e"), (F.col("q.user_id") == F.col("e.user_id")) & near).select("q.qid", "e.event_id")


def answer_arrivals(arrivals: DataFrame, graph: PropertyGraph, k: int, sink: Callable[[DataFrame, int], None], checkpoint: str, per_batch: int = 512) -> StreamingQuery:
    """Answer a stream of queries (tid, v): what arrived since the last trigger is one batch of bit lanes.

    `sink` gets (answers, batch id) and must replace what an earlier run of the same batch wrote.
    """

    def work(batch: DataFrame, number: int) -> None:
        asked = batch.select("tid", "v").distinct()
        sink(concurrent.run(graph, asked, k, batch_size=per_batch), number)

    return arrivals.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def append_edges(edges: DataFrame, path: str, checkpoint: str, p: int = 3, cuts: DataFrame | None = None, on_cuts: Callable[[DataFrame, bool], None] | None = None, tolerance: float = 0.2) -> StreamingQuery:
    """Add a stream of edges to the stored ones, a folder a batch, so that a batch that runs again replaces its own.

    With `cuts` (ranges of `partition.range_cut`), the ranges' loads are summed after each batch, and `on_cuts` gets the
    cuts and whether they are new ones, made because a range holds more than (1 + tolerance) times the mean.
    """
    held = [cuts]

    def work(batch: DataFrame, number: int) -> None:
        batch.select("src", "dst", "w").write.mode("overwrite").parquet(f"{path}/batch={number}")
        if held[0] is not None:
            stored = batch.sparkSession.read.parquet(path).select("src", "dst")
            now, moved = partition.rebalance(held[0], stage(ingest.degrees(stored), "stream-degrees"), p, tolerance)
            held[0] = stage(now, "stream-cuts")
            if on_cuts is not None:
                on_cuts(held[0], moved)

    return edges.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def late_rows(query: StreamingQuery) -> int:
    """How many rows the stateful operators of a stream have dropped so far, as they came after the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for progress in query.recentProgress for op in progress["stateOperators"])


#: The state store that keeps the keys of a map one by one.
_STORE = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def running_reach(hits: DataFrame, give_up_ms: int = 3_600_000, late: str = "10 minutes") -> DataFrame:
    """(tid, n_seen): how many vertices each traversal has seen so far, its visited set being kept as state.

    hits (tid, v) is a stream. The set is a map in the state store, so a batch touches the vertices that it brings, not
    those that are known. With a column ts, a traversal is given up `give_up_ms` after its last hit, by event time.
    """
    from pyspark.sql.streaming import StatefulProcessor

    timed = "ts" in hits.columns

    class Reach(StatefulProcessor):
        def init(self, handle) -> None:
            self.handle = handle
            self.seen = handle.getMapState("seen", "v long", "one boolean")
            self.total = handle.getValueState("total", "n long")

        def handleInputRows(self, key, rows, timers) -> Iterator[pd.DataFrame]:
            n = self.total.get()[0] if self.total.exists() else 0
            for frame in rows:
                for v in frame["v"].unique().tolist():
                    if not self.seen.containsKey((v,)):
                        self.seen.updateValue((v,), (True,))
                        n += 1
            self.total.update((n,))
            if timed:
                for (at,) in list(self.handle.listTimers()):
                    self.handle.deleteTimer(at)
                self.handle.registerTimer(timers.getCurrentWatermarkInMs() + give_up_ms)
            yield pd.DataFrame({"tid": [key[0]], "n_seen": [n]})

        def handleExpiredTimer(self, key, timers, expired) -> Iterator[pd.DataFrame]:
            self.seen.clear()
            self.total.clear()
            yield pd.DataFrame({"tid": pd.Series([], dtype="int64"), "n_seen": pd.Series([], dtype="int64")})

        def close(self) -> None:
            pass

    hits.sparkSession.conf.set("spark.sql.streaming.stateStore.providerClass", _STORE)
    rows = hits.withWatermark("ts", late) if timed else hits
    return rows.groupBy("tid").transformWithStateInPandas(Reach(), "tid long, n_seen long", "update", "EventTime" if timed else "None")
