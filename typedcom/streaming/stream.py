"""Structured Streaming: change streams, windowed activity, searches kept under a stream."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..model import TypedGraph, vertex_id
from ..operators.dynamic import GraphStore
from ..operators.search import open_searches, update_searches
from ..plans.durable import cut, drop, own_folder
from ..rules import RuleSet
from ..sources.builders import event_keys

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Events as a stream of parquet files; ts as a timestamp, which watermarks need."""
    s = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def user_key_edges(events: DataFrame) -> DataFrame:
    """(src, dst, ts): an edge between user and key for every event that has one."""
    e = event_keys(events).where("k is not null")
    a, b = vertex_id("U", F.col("user_id")), vertex_id("K", F.col("k"))
    return e.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), "ts")


def windowed_activity(events: DataFrame, kind: str = "tumbling", length: str = "1 hour", slide: str = "30 minutes", late: str | None = None) -> DataFrame:
    """Events per window and type; batch or stream (late: the watermark)."""
    events = events.withColumn("ts", F.col("ts").cast("timestamp"))
    events = events.withWatermark("ts", late) if late else events
    w = {"tumbling": lambda: F.window("ts", length), "sliding": lambda: F.window("ts", length, slide), "session": lambda: F.session_window("ts", length)}[kind]()
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def late_rows(events: DataFrame, delay_seconds: int) -> DataFrame:
    """Rows whose ts lies more than the delay behind the largest ts that arrived before them; arrival is in order of event_id.

    Arrival is cut into ranges: the maxima of earlier ranges meet a running maximum inside each, so
    no task orders all rows.
    """
    from pyspark.sql.window import Window

    e = events.withColumn("t", F.unix_micros(F.col("ts").cast("timestamp"))).withColumn("range", F.floor(F.col("event_id") / 1000))
    top = e.groupBy("range").agg(F.max("t").alias("m"))
    before = top.select("range", F.max("m").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    own = F.max("t").over(Window.partitionBy("range").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    return e.withColumn("own", own).join(before, "range").where(F.greatest("before", "own") - F.col("t") > delay_seconds * 1_000_000).drop("t", "range", "own", "before")


class EdgeWindow(StatefulProcessor):
    """Per edge, until when it stands: emits an add when it appears and a del when it runs out."""

    def __init__(self, seconds: int):
        self.micros = seconds * 1_000_000

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.until = handle.getValueState("until", "until long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        until = self.until.get()[0] if self.until.exists() else None
        out = []
        for t in sorted({t for pdf in rows for t in pdf["t"].tolist()}):
            if until is not None and t >= until:
                out.append(("del", key[0], key[1], until))
                until = None
            if until is None:
                out.append(("add", key[0], key[1], t))
            until = max(until or 0, t + self.micros)
        for timer in list(self.handle.listTimers()):
            self.handle.deleteTimer(timer)
        self.until.update((until,))
        self.handle.registerTimer(until // 1000)
        yield pd.DataFrame(out, columns=["op", "src", "dst", "t"])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        out = []
        if self.until.exists():
            out.append(("del", key[0], key[1], self.until.get()[0]))
            self.until.clear()
        yield pd.DataFrame(out, columns=["op", "src", "dst", "t"])

    def close(self) -> None:
        pass


def stream_window_changes(edges: DataFrame, seconds: int, late: str = "1 hour") -> DataFrame:
    """Changes of the sliding-window graph as a stream, with one value of state per live edge (RocksDB state store)."""
    e = edges.withWatermark("ts", late).withColumn("t", F.unix_micros("ts"))
    return e.groupBy("src", "dst").transformWithStateInPandas(statefulProcessor=EdgeWindow(seconds), outputStructType="op string, src long, dst long, t long", outputMode="Append", timeMode="EventTime")


def stream_search(changes: DataFrame, g: TypedGraph, s: RuleSet, queries: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str | None = None):
    """Keeps the answers of queries under a stream of (op, src, dst): each batch changes the stored graph and brings the searches it concerns up to date; the sink gets (answers, batch id).

    Searches are opened once, on the graph that is given; a batch takes up the stored states of those
    queries that watch an end of a change.  A batch that is replayed after a failure has the same id,
    so a sink keyed by id is idempotent; an application that starts again gives the graph as of its
    checkpoint.  A batch comes in a session of the stream's, which plans without adaptive execution; it
    is written once and read in the session of the queries, where all joins with the graph are planned.
    """
    store = GraphStore(g)
    kept = [open_searches(store.g, s, queries)]

    def each(batch: DataFrame, batch_id: int) -> None:
        came = cut(batch.select("op", "src", "dst"), "batch")
        now, real = store.apply(queries.sparkSession.read.schema(came.schema).parquet(came._typedcom_path))
        drop(came)
        new = update_searches(now, s, kept[0], real)
        sink(new.drop("state", "watch", "wait").withColumn("batch_id", F.lit(batch_id)), batch_id)
        drop(kept[0])
        kept[0] = new

    where = checkpoint or f"{own_folder(queries.sparkSession)}/stream-search"
    return changes.writeStream.foreachBatch(each).option("checkpointLocation", where).trigger(availableNow=True).start()
