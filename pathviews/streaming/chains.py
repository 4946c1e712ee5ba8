"""Path answers over event streams, windowed counts, and views kept up to date as edges arrive."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathviews.lang.automata import Dfa, useful
from pathviews.operators.reach import as_symbols, finals_of, reach, step, symbols_of, transitions
from pathviews.plans.rewriting import Setting
from pathviews.sources.graphs import load_graph, load_table
from pathviews.sources.shared import Grown, cut

EVENTS = "event_id long, user_id long, event_type string, micros long"
FOUND = "src string, dst string"
#: How late an event may be, in seconds, before the watermark leaves it out.
DELAY = 0
#: The type of the event that closes a finite stream: it moves the watermark past all others and is itself never read.
CLOSING = "__closing"


def stepper(d: Dfa, horizon: int | None = None):
    """A stateful operator for one user's events: live starts, by state, move on with each event's type.

    Events wait until the watermark has passed them and are then replayed in order of time and id, so what arrives out of
    order within the watermark changes no answer; what is older than the watermark never gets here. A user's timeout is
    set to the first waiting event. Starts are kept by state, so a state that moves costs one entry however many starts it
    has. ``horizon``, in seconds, forgets starts that much older than the watermark, for languages without an end; without
    it they are kept for as long as they can still lead to an answer. A user with nothing live or waiting has no state.
    """
    d = useful(d)
    arcs, finals = d.arcs, d.finals
    # from where another event can still bring an answer
    alive = {q for q, a in enumerate(arcs) if a}

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        live, waiting = json.loads(state.get[0]) if state.exists else ({}, [])
        live, waiting = {int(q): starts for q, starts in live.items()}, [tuple(x) for x in waiting]
        if not state.hasTimedOut:
            for part in batches:
                part = part[part.event_type != CLOSING]
                waiting += zip(part.micros.tolist(), part.event_id.tolist(), part.event_type.tolist(), strict=True)
        passed = state.getCurrentWatermarkMs() * 1000
        waiting.sort()
        ready = sum(micros <= passed for micros, _, _ in waiting)
        out = []
        for micros, event, kind in waiting[:ready]:
            moved: dict[int, list] = {}
            for q, starts in live.items():
                if kind in arcs[q]:
                    moved.setdefault(arcs[q][kind], []).extend(starts)
            for q in moved.keys() & finals:
                out += [(f"e:{start}", f"e:{event}") for start, _ in moved[q]]
            if 0 in finals:
                out.append((f"e:{event}", f"e:{event}"))
            live = {q: starts for q, starts in moved.items() if q in alive}
            if 0 in alive:
                live.setdefault(0, []).append((event, micros))
        waiting = waiting[ready:]
        if horizon is not None:
            oldest = passed - horizon * 1_000_000
            live = {q: kept for q, starts in live.items() if (kept := [x for x in starts if x[1] >= oldest])}
        if live or waiting:
            state.update((json.dumps([live, waiting]),))
            if waiting:
                state.setTimeoutTimestamp(max(waiting[0][0] // 1000, state.getCurrentWatermarkMs()) + 1)
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=["src", "dst"])

    return run


def timed(events: DataFrame, delay: int = DELAY) -> DataFrame:
    """A stream of events with their time as a column under a watermark."""
    return events.withColumn("t", F.timestamp_micros("micros")).withWatermark("t", f"{delay} seconds")


def answer_stream(events: DataFrame, d: Dfa, delay: int = DELAY, horizon: int | None = None) -> DataFrame:
    """(src, dst) for a stream with event_id, user_id, event_type and micros."""
    return timed(events, delay).groupBy("user_id").applyInPandasWithState(stepper(d, horizon), FOUND, "held string", "append", GroupStateTimeout.EventTimeTimeout)


def in_parts(spark: SparkSession, sf_dir: str, path: str, parts: int, shuffled: bool = False) -> int:
    """The events as files by time (or out of order), in the order in which a stream will read them, and the event that
    closes the stream; returns the seconds between the first and the last event."""
    events = load_table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("micros"))
    low, high = events.agg(F.min("micros"), F.max("micros")).first()
    part = F.least(F.lit(parts - 1), F.floor((F.col("micros") - low) * parts / F.lit(max(1, high - low))))
    order = range(parts) if not shuffled else [*range(1, parts), 0]
    for i in order:
        events.where(part == i).coalesce(1).write.mode("append").parquet(f"{path}/events")
    far = high + 2 * (high - low) + 10 * 86_400_000_000
    spark.createDataFrame([(-1, -1, CLOSING, far)], EVENTS).coalesce(1).write.mode("append").parquet(f"{path}/events")
    return (high - low) // 1_000_000 + 1


def source(spark: SparkSession, path: str) -> DataFrame:
    """The files that ``in_parts`` wrote, one a micro-batch."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{path}/events")


def sunk(stream: DataFrame, path: str) -> DataFrame:
    """Runs a stream to its end into a table, and reads that."""
    stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/check").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{path}/out")


def run_once(spark: SparkSession, sf_dir: str, d: Dfa, path: str, parts: int = 2, shuffled: bool = False) -> DataFrame:
    """Streams the events, one file a micro-batch, into a table of answers. ``shuffled``: the oldest part comes last, within
    a watermark that waits for it."""
    seconds = in_parts(spark, sf_dir, path, parts, shuffled)
    return sunk(answer_stream(source(spark, path), d, seconds if shuffled else DELAY), path)


def streamed_windows(spark: SparkSession, sf_dir: str, path: str, width: str = "1 day", parts: int = 3) -> DataFrame:
    """Label counts by tumbling window from a stream whose oldest part comes last, each window once, when it is closed."""
    seconds = in_parts(spark, sf_dir, path, parts, True)
    counts = timed(source(spark, path), seconds).groupBy(F.window("t", width).alias("w"), "event_type").agg(F.count("*").alias("events"))
    return sunk(counts.select(F.col("w.start").alias("start"), "event_type", "events"), path).where(F.col("event_type") != CLOSING).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "events")


def streamed_sessions(spark: SparkSession, sf_dir: str, path: str, gap: int, parts: int = 3) -> DataFrame:
    """Sessions of each user, runs of events less than ``gap`` seconds apart, from a stream; each once, when it is closed."""
    in_parts(spark, sf_dir, path, parts)
    rows = timed(source(spark, path)).groupBy("user_id", F.session_window("t", f"{gap} seconds").alias("w")).count()
    return sunk(rows.select("user_id", F.col("w.start").alias("start")), path).where("user_id >= 0").groupBy("user_id").agg(F.count("*").alias("sessions"))


def windowed_counts(events: DataFrame, width: str) -> DataFrame:
    """Label counts by tumbling window; the same expression on a stream with a watermark."""
    rows = events.withColumn("t", F.col("ts").cast("timestamp"))
    grouped = rows.groupBy(F.window("t", width).alias("w"), "event_type").agg(F.count("*").alias("events"))
    return grouped.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "events")


def session_counts(events: DataFrame, seconds: int) -> DataFrame:
    """Sessions of each user: runs of events less than ``seconds`` apart."""
    rows = events.withColumn("t", F.col("ts").cast("timestamp"))
    sessions = rows.groupBy("user_id", F.session_window("t", f"{seconds} seconds")).count()
    return sessions.groupBy("user_id").agg(F.count("*").alias("sessions"))


class GrownView:
    """Reach rows of a view kept under inserted edges: only walks that use a new edge are extended."""

    def __init__(self, spark: SparkSession, d: Dfa, labels: tuple[str, ...]):
        self.spark, self.d, self.labels = spark, useful(d), labels
        self.arcs = transitions(spark, self.d)
        self.edges: Grown | None = None
        self.known: Grown | None = None

    def insert(self, batch: DataFrame) -> DataFrame:
        """The new answers that a batch of edges brings."""
        new = cut(as_symbols(batch, self.labels, symbols_of(self.d)))
        nodes = new.select(F.col("src").alias("node")).distinct()
        if self.known is None or self.edges is None:
            self.edges, self.known = Grown(new), Grown(reach(new, self.d, nodes, "loop"))
            return finals_of(self.known.rows(), self.d)
        self.edges.add(new)
        key = ["src", "node", "state"]
        self.known.add(nodes.select(F.col("node").alias("src"), "node", F.lit(0).alias("state")).join(self.known.rows(), key, "left_anti"))
        # only walks over a new edge are extended
        fresh = Grown(step(self.known.rows(), self.arcs, new).join(self.known.rows(), key, "left_anti"))
        frontier = fresh.rows()
        while not frontier.isEmpty():
            known = self.known.rows().unionByName(fresh.rows())
            frontier = fresh.add(step(frontier, self.arcs, self.edges.rows()).join(known, key, "left_anti"))
        found = cut(finals_of(fresh.rows(), self.d))
        self.known.add(fresh.rows())
        return found


def grown_view(spark: SparkSession, sf_dir: str, s: Setting, view: str = "v1", batches: int = 2) -> DataFrame:
    """A view of the web graph grown from batches of edges; equal to computing it afresh."""
    edges = cut(load_graph(spark, sf_dir, "web").edges)
    grown = GrownView(spark, s.views[view], s.labels)
    out = None
    for i in range(batches):
        part = edges.where(F.pmod(F.xxhash64("src", "label", "dst"), F.lit(batches)) == i)
        own = cut(grown.insert(part))
        out = own if out is None else out.unionByName(own)
    return out.distinct()


def edge_stream(spark: SparkSession, edges: DataFrame, path: str) -> DataFrame:
    """Edges through a file source and a file sink."""
    edges.repartition(2).write.parquet(f"{path}/in")
    stream = spark.readStream.schema("src string, label string, dst string").option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/check").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("src string, label string, dst string").parquet(f"{path}/out")


