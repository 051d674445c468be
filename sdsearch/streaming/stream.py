"""Graphs from event streams, matched against standing queries as their windows close.

A window of a user is one graph; a watermark says when it is complete, so results only ever grow."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import SearchConfig
from ..functions.distance import Distance, mutation
from ..operators import index as ix
from ..operators.enumerate import Query
from ..plans.search import run
from ..sources.graphdb import GraphDb, from_rows

#: Columns that a stream of events has.
EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark, path: str, schema: str = EVENT_SCHEMA, per_trigger: int | None = None) -> DataFrame:
    """A folder of parquet files as a stream."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", per_trigger) if per_trigger else reader).parquet(path)


def _span(kind: str, width: str, slide: str | None) -> Column:
    if kind == "session":
        return F.session_window("ts", width)
    return F.window("ts", width, slide) if kind == "sliding" and slide else F.window("ts", width)


def graphs(events: DataFrame, kind: str = "tumbling", width: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """user_id, start, end, events (id, time, type, value): a row a closed window of a user."""
    marked = events.withWatermark("ts", late)
    grouped = marked.groupBy("user_id", _span(kind, width, slide).alias("w")).agg(F.collect_list(F.struct("ts", "event_id", "event_type", "value")).alias("events"))
    return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.array_sort("events").alias("events"))


def edges_of(windows: DataFrame) -> DataFrame:
    """gid, src, dst, elabel, eweight of rows of `graphs`: hours that follow each other; gid from user and start."""
    gid = F.xxhash64("user_id", "start")
    step = F.explode(F.expr("transform(sequence(0, size(events) - 2), i -> named_struct('a', events[i], 'b', events[i + 1]))"))
    steps = windows.where("size(events) > 1").select(gid.alias("gid"), step.alias("s")).select("gid", F.hour("s.a.ts").cast("long").alias("h"), F.hour("s.b.ts").cast("long").alias("n"), F.col("s.a.event_type").alias("t"), F.col("s.a.value").alias("x"))
    return steps.where("h <> n").groupBy("gid", F.least("h", "n").alias("src"), F.greatest("h", "n").alias("dst")).agg(F.min("t").alias("elabel"), F.min("x").alias("eweight"))


def db_of(windows: DataFrame) -> GraphDb:
    edges = edges_of(windows)
    ends = edges.select("gid", F.explode(F.array("src", "dst")).alias("vid")).distinct()
    return GraphDb(ends.select("gid", "vid", F.lit("?").alias("vlabel"), F.lit(0.0).alias("vweight")), edges)


#: Edges of a graph kept as state, as `edges_of` names them.
_EDGES = "array<struct<src: long, dst: long, elabel: string, eweight: double>>"


class _OpenGraph:
    """A user's graph while it grows: its edges, at most one for each pair of hours, and its last event."""

    def __init__(self, n: int = 0, first: int = 0, last: list | None = None, edges: dict | None = None) -> None:
        self.n, self.first, self.last, self.edges = n, first, last, edges or {}

    def add(self, event: list) -> None:
        """The next event in time: microseconds, id, type, value, hour."""
        if self.n and self.last[4] != event[4]:
            _, _, label, weight, hour = self.last
            ends = f"{min(hour, event[4])}-{max(hour, event[4])}"
            self.edges[ends] = [min((x for x in pair if x is not None), default=None) for pair in zip(self.edges.get(ends, (None, None)), (label, weight), strict=True)]
        self.first = self.first if self.n else event[0]
        self.n, self.last = self.n + 1, event

    def row(self, user) -> tuple:
        edges = [dict(zip(("src", "dst"), map(int, ends.split("-")), strict=True), elabel=label, eweight=weight) for ends, (label, weight) in sorted(self.edges.items())]
        return user, self.n, self.first, self.last[0], json.dumps(edges)


def stateful_graphs(events: DataFrame, gap_minutes: int = 60, late: str = "1 hour") -> DataFrame:
    """user_id, n_events, first_us, last_us, edges (src, dst, elabel, eweight): open graphs kept as state, closed once
    the watermark is a gap past them. A graph ends where a user pauses for more than the gap.

    Times are microseconds since the epoch, edges those of `edges_of`. Events at or before the watermark are folded into
    edges in order of time and id, so the state is a few hundred edges at most and the events that may still be
    overtaken, however long a user goes on. Rows without a time belong to no graph; a value that is null or not a number
    weighs nothing."""
    gap = gap_minutes * 60_000_000
    columns = ["user_id", "n_events", "first_us", "last_us", "edges"]

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        parts, waiting = json.loads(state.get[0]) if state.exists else ([], [])
        open_, out = _OpenGraph(*parts), []
        if not state.hasTimedOut:
            for b in batches:
                for us, number, kind, value, hour in zip(b["us"], b["event_id"], b["event_type"], b["value"], b["hour"], strict=True):
                    waiting.append([int(us), None if pd.isna(number) else int(number), None if pd.isna(kind) else kind, None if pd.isna(value) else float(value), int(hour)])
        waiting.sort(key=lambda e: (e[0], e[1] is not None, e[1] or 0, e[2] or "", e[3] or 0.0))
        mark = state.getCurrentWatermarkMs() * 1000
        settled = sum(e[0] <= mark for e in waiting)
        for e in waiting[:settled]:
            if open_.n and e[0] - open_.last[0] > gap:
                out.append(open_.row(key[0]))
                open_ = _OpenGraph()
            open_.add(e)
        waiting = waiting[settled:]
        if open_.n and open_.last[0] + gap <= mark:
            out.append(open_.row(key[0]))
            open_ = _OpenGraph()
        if open_.n or waiting:
            state.update((json.dumps([[open_.n, open_.first, open_.last, open_.edges], waiting]),))
            due = min(e[0] + wait for e, wait in ((open_.last, gap), (waiting and waiting[0], 0)) if e)
            state.setTimeoutTimestamp(max(due // 1000, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=columns)

    marked = events.where("ts IS NOT NULL").withWatermark("ts", late).select("user_id", "ts", F.unix_micros("ts").alias("us"), "event_id", "event_type", "value", F.hour("ts").alias("hour"))
    shape = "user_id long, n_events long, first_us long, last_us long, edges string"
    rows = marked.groupBy("user_id").applyInPandasWithState(step, shape, "held string", "append", GroupStateTimeout.EventTimeTimeout)
    return rows.withColumn("edges", F.from_json("edges", _EDGES))


def match(windows: DataFrame, skeletons, queries: list[Query], config: SearchConfig, sink: Callable[[DataFrame, int], None], checkpoint: str | None = None, distance: Distance | None = None):
    """Starts a stream that searches each batch of closed windows for the standing queries and gives answers to sink."""

    def batch(rows: DataFrame, number: int) -> None:
        own = rows.persist()
        if not own.isEmpty():
            db = db_of(own).stored()
            found = ix.build(db, skeletons, distance or mutation(edge_only=True))
            sink(run(db, found, queries, config).select("qid", "gid", "distance"), number)
        own.unpersist()

    writer = windows.writeStream.outputMode("append").foreachBatch(batch)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).trigger(availableNow=True).start()


def index_sink(windows: DataFrame, skeletons, distance, path: str, checkpoint: str | None = None):
    """Starts a stream that adds each batch's fragments to the index at a path, for index.load; a batch seen again is
    written over. A window closes once, so its graph comes once."""

    def batch(rows: DataFrame, number: int) -> None:
        built = ix.build(db_of(rows).stored(), skeletons, distance, "scan")
        for name, frame in (("postings", built.postings), ("dictionary", built.dictionary)):
            frame.write.mode("overwrite").partitionBy("class_key").parquet(f"{path}/{name}/batch={number}")
        built.graphs.write.mode("overwrite").parquet(f"{path}/graphs/batch={number}")
        ix.describe(replace(built, n=-1, kind=ix.choose(distance)), path)

    writer = windows.writeStream.outputMode("append").foreachBatch(batch)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).trigger(availableNow=True).start()


def enrich(events: DataFrame, costs: DataFrame, label: str = "event_type") -> DataFrame:
    """Stream with a static table: the cost of each event's label against a reference one."""
    small = costs.select(F.col("from_label").alias(label), F.col("to_label"), F.col("score"))
    return events.join(F.broadcast(small), label, "left")


def follow(a: DataFrame, b: DataFrame, minutes: int = 60, late: str = "1 hour") -> DataFrame:
    """Stream with stream: events of b within so many minutes after one of a by the same user."""
    left = a.withWatermark("ts", late).select(F.col("user_id").alias("ua"), F.col("event_id").alias("first_id"), F.col("ts").alias("ta"))
    right = b.withWatermark("ts", late).select(F.col("user_id").alias("ub"), F.col("event_id").alias("second_id"), F.col("ts").alias("tb"))
    return left.join(right, F.expr(f"ua = ub AND tb >= ta AND tb <= ta + INTERVAL {minutes} MINUTES")).where("first_id <> second_id").select("first_id", "second_id")


def late_counts(query) -> int:
    """Rows that came after the watermark and were left out, over a query's progress so far."""
    return sum(s.get("numRowsDroppedByWatermark", 0) if isinstance(s, dict) else s.numRowsDroppedByWatermark for p in query.recentProgress for s in (p["stateOperators"] if isinstance(p, dict) else p.stateOperators))


def drain(frame: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what there is, into a table in memory."""
    q = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return frame.sparkSession.table(name)


def land(frame: DataFrame, path: str) -> DataFrame:
    """Runs a stream over what there is, into files at a path, where its progress is kept as well: the rows never meet
    in the driver."""
    q = frame.writeStream.format("parquet").option("checkpointLocation", f"{path}/progress").option("path", f"{path}/rows").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(f"{path}/rows")
