"""Structured Streaming around the index: edges from event streams, windows, late rows, streaming queries, an edge buffer.

Every stream takes an ``availableNow`` trigger in tests, so that its result can be compared with a batch plan.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.graph import LabelGraph, merge_rows
from ..plans.hierarchy import Hierarchy, build_index
from ..plans.sweep import reach_batch
from ..storage import new_path, settle

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet") -> DataFrame:
    """Stream of event files in a folder, schema enforced."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", 1).parquet(folder)


def to_seconds(events: DataFrame) -> DataFrame:
    """Times rounded to whole seconds, halves to even ones."""
    return events.withColumn("ts", F.timestamp_seconds(F.rint(F.unix_micros("ts") / 1_000_000).cast("bigint")))


def raw_edge_stream(events: DataFrame) -> DataFrame:
    """Bipartite edges user to event, labelled by type: (ts, src, dst, label)."""
    return events.select("ts", F.col("user_id").alias("src"), F.col("event_id").alias("dst"), F.col("event_type").alias("label"))


def distinct_edges(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each edge once within the watermark."""
    return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst", "label"])


def label_histogram(events: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """(start, label, n) over tumbling, sliding or session windows."""
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", slide)}[kind]()
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), F.col("event_type").alias("label")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "label", "n")


def previous_event_edges(events: DataFrame) -> DataFrame:
    """(src, dst, label): event to next event of its user, by per-user state that holds the last event. Events of a user
    must come in time order from batch to batch; within a batch they are sorted."""

    def step(key, frames, state: GroupState):
        last = state.get if state.exists else None
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        out = []
        for event_id, kind in zip(rows["event_id"], rows["event_type"], strict=True):
            if last is not None:
                out.append((last[0], int(event_id), last[1]))
            last = (int(event_id), kind)
        state.update(last)
        yield pd.DataFrame(out, columns=["src", "dst", "label"])

    return events.groupBy("user_id").applyInPandasWithState(step, "src bigint, dst bigint, label string", "event_id bigint, label string", "append", GroupStateTimeout.NoTimeout)


def interval_pairs(left: DataFrame, right: DataFrame, minutes: int = 30, delay: str = "1 hour") -> DataFrame:
    """(a, b): events of one user at most so many minutes apart, from two streams."""
    a = left.select(F.col("user_id").alias("u1"), F.col("event_id").alias("a"), F.col("ts").alias("t1")).withWatermark("t1", delay)
    b = right.select(F.col("user_id").alias("u2"), F.col("event_id").alias("b"), F.col("ts").alias("t2")).withWatermark("t2", delay)
    near = (F.col("u1") == F.col("u2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {minutes} MINUTES"))
    return a.join(b, near).select("a", "b")


def drain(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there and gives its output: a table for append; the last state for the other modes."""
    spark = stream.sparkSession
    state = checkpoint or new_path(spark, "stream-state")
    out = new_path(spark, "stream-out")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start()
    else:
        keep: Callable = lambda df, batch: df.write.mode("overwrite" if mode == "complete" else "append").parquet(out)
        query = stream.writeStream.foreachBatch(keep).option("checkpointLocation", state).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def late_rows(events: DataFrame, delay: str = "1 hour") -> tuple[DataFrame, Callable[[], int]]:
    """Counts by day behind a watermark, and a function that gives how many rows came too late, from the progress of the
    queries that ran."""
    counts = events.withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")

    def dropped() -> int:
        return sum(int(op["numRowsDroppedByWatermark"]) for q in events.sparkSession.streams.active for p in q.recentProgress for op in p["stateOperators"])

    return counts, dropped


def answer_stream(h: Hierarchy, queries: DataFrame) -> DataFrame:
    """Answers of a stream of queries (qid, s, t, delta) against an index, batch after batch."""
    spark = queries.sparkSession
    out = new_path(spark, "answers")
    run = lambda df, batch: reach_batch(h, df).write.mode("append").parquet(out)
    queries.writeStream.foreachBatch(run).option("checkpointLocation", new_path(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


class EdgeBuffer:
    """An index and the edges that came after it. Queries alternate sweep and buffer until nothing is new; the index is
    rebuilt when the buffer passes ``bound`` edges."""

    def __init__(self, h: Hierarchy, bound: int = 10_000):
        self.h, self.bound, self.rebuilds = h, bound, 0
        self.extra = h.spark.createDataFrame([], "src bigint, dst bigint, phi array<bigint>")

    def add(self, edges: DataFrame) -> None:
        self.extra = settle(merge_rows(self.extra.union(edges.select("src", "dst", "phi"))), "buffer")
        if self.extra.count() > self.bound:
            whole = self.h.graph_at(0)
            more = self.extra.select(F.col("src").alias("v")).union(self.extra.select("dst"))
            self.h = build_index(LabelGraph(whole.vertices.union(more).distinct(), merge_rows(whole.edges.union(self.extra))), options=None, core_budget_bytes=self.h.options.get("core_budget_bytes", 1 << 20))
            self.extra = self.extra.limit(0)
            self.rebuilds += 1

    def reach_batch(self, queries: DataFrame) -> DataFrame:
        from ..plans.sweep import _hop, answers_of, reached_by

        queries = settle(queries.select("qid", "s", "t", "delta"), "queries")
        reached = settle(queries.select("qid", F.col("s").alias("v"), "delta").distinct(), "reached")
        while True:
            # Each vertex reached so far is a source of its own query for the sweep.
            seeds = reached.select("qid", F.col("v").alias("s"), F.col("v").alias("t"), "delta")
            swept = settle(reached_by(self.h, seeds, with_target=False, prune_layers=False).distinct(), "swept")
            step = _hop(swept, self.extra).distinct().join(swept.select("qid", "v"), ["qid", "v"], "left_anti").select("qid", "v", "delta")
            merged = settle(swept.union(step), "reached")
            if merged.count() == swept.count():
                return answers_of(queries, swept)
            reached = merged

    def consume(self, edges: DataFrame, checkpoint: str | None = None) -> None:
        """Adds a stream of (src, dst, phi), batch after batch."""
        edges.writeStream.foreachBatch(lambda df, batch: self.add(df)).option("checkpointLocation", checkpoint or new_path(self.h.spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
