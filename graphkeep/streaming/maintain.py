"""Streams of updates: sources, cleaning, windows, and maintenance in micro-batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from graphkeep import policy, updates
from graphkeep.model import Delta, Graph
from graphkeep.operators import iso, kws, rpq, scc
from graphkeep.plans.iterate import cut
from graphkeep.sources.encode import EVENT_CODES
from graphkeep.sources.store import StateStore

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1, watermark: str = "2 hours") -> DataFrame:
    """Events with their activity node, replays dropped: an event that comes again within the watermark
    is left out, one later than the watermark too."""
    e = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    code = F.lit(None).cast("int")
    for name, c in EVENT_CODES.items():
        code = F.when(F.col("event_type") == name, c).otherwise(code)
    k = F.get_json_object("props", "$.k").cast("bigint")
    node = (F.col("user_id") * 1000 + F.floor(k / 10) * 10 + code).cast("bigint")
    e = e.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", node.alias("node"))
    return e.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def steps(events: DataFrame, idle_seconds: int | None = None) -> DataFrame:
    """(seq, op, src, dst, src_label, dst_label): an insertion for each pair of a user's consecutive
    events, across micro-batches, in order of time within one; state is each user's last event.

    With idle_seconds the state of a user goes once the watermark has passed the last event by so
    much, and the next event starts anew; without, a user's last event is kept for ever.
    """
    schema = "seq long, op string, src long, dst long, src_label string, dst_label string"
    state = "node long, label string, ts timestamp"

    names = ["seq", "op", "src", "dst", "src_label", "dst_label"]

    def run(key: tuple, batches: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        if held.hasTimedOut:
            held.remove()
            yield pd.DataFrame([], columns=names)
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        last = held.get if held.exists else None
        out = []
        for r in rows.itertuples():
            if last is not None and last[0] != r.node:
                out.append((r.event_id, "+", last[0], r.node, last[1], r.event_type))
            last = (r.node, r.event_type, r.ts)
        held.update(tuple(last))
        if idle_seconds is not None:
            ends = int(pd.Timestamp(last[2]).timestamp() * 1000) + idle_seconds * 1000
            held.setTimeoutTimestamp(max(ends, held.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=names)

    timeout = GroupStateTimeout.NoTimeout if idle_seconds is None else GroupStateTimeout.EventTimeTimeout
    return events.groupBy("user_id").applyInPandasWithState(run, schema, state, "append", timeout)


def with_labels(log: DataFrame, vertices: DataFrame) -> DataFrame:
    """A log, streamed or not, whose missing labels are filled from a static table of vertices (id, label)."""
    known = vertices.select("id", "label")
    a = known.select(F.col("id").alias("src"), F.col("label").alias("_a"))
    b = known.select(F.col("id").alias("dst"), F.col("label").alias("_b"))
    both = log.join(a, "src", "left").join(b, "dst", "left")
    return both.withColumns({"src_label": F.coalesce("src_label", "_a"), "dst_label": F.coalesce("dst_label", "_b")}).select(*log.columns)


def last_per_edge(log: DataFrame) -> DataFrame:
    """The newest operation of each edge within a batch of a log."""
    newest = F.max_by(F.struct("op", "src_label", "dst_label"), "seq").alias("n")
    return log.groupBy("src", "dst").agg(F.max("seq").alias("seq"), newest).select("seq", "n.op", "src", "dst", "n.src_label", "n.dst_label")


def volume(changes: DataFrame, ts: str, size: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Changes counted by op in tumbling or sliding windows; needs a timestamp column."""
    window = F.window(ts, size, slide) if slide else F.window(ts, size)
    return changes.withWatermark(ts, late).groupBy(window.alias("w"), "op").agg(F.count(F.lit(1)).alias("n")).select("w.start", "w.end", "op", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """(user_id, start, end, n) of each user's sessions, separated by the gap."""
    w = F.session_window("ts", gap).alias("w")
    return events.groupBy("user_id", w).agg(F.count(F.lit(1)).alias("n")).select("user_id", "w.start", "w.end", "n")


def with_expiry(arrivals: DataFrame, seconds: int, ts: str = "ts") -> DataFrame:
    """A log in which every insertion is followed by a deletion of the edge some time later, in order
    of time; an edge that arrives again before it expires lives on."""
    gone = arrivals.withColumn(ts, F.col(ts) + F.make_interval(secs=F.lit(seconds))).withColumn("op", F.lit("-"))
    both = arrivals.withColumn("op", F.lit("+")).unionByName(gone)
    later = Window.partitionBy("src", "dst").orderBy(F.col(ts).desc())
    return both.withColumn("live", F.max(F.when(F.col("op") == "+", F.col(ts))).over(Window.partitionBy("src", "dst").orderBy(ts))).where(
        (F.col("op") == "+") | (F.col("live") + F.make_interval(secs=F.lit(seconds)) <= F.col(ts))
    ).drop("live")


#: Tables of a stored state and the columns they are bucketed by.
STORED = {"vertices": "id", "edges": "src", "kdist": "node", "pmark": "v", "comp": "id", "q_edge": "csrc", "q_rank": "comp", "maps": None}


def state_store(spark: SparkSession, path: str, state, buckets: int = 16) -> StateStore:
    """A store for a state's graph and tables."""
    keys = {name: STORED[name] or df.columns[0] for name, df in _tables(state).items()}
    return StateStore(spark, path, keys, buckets)


def _tables(state) -> dict[str, DataFrame]:
    return {"vertices": state.graph.vertices, "edges": state.graph.edges, **state.aux()}


def restored(state, store: StateStore):
    """The state as of the store's newest version: graph and tables are read from it, so plans don't
    grow from batch to batch and a restarted stream goes on where it ended."""
    held = {name: store.load(name, df.schema) for name, df in _tables(state).items()}
    graph = Graph(held.pop("vertices"), held.pop("edges"))
    more = {}
    if isinstance(state, rpq.RpqState):
        more["ledges"] = rpq.labelled(graph)
    elif isinstance(state, iso.IsoState):
        more["ledges"] = iso.labelled(graph)
    elif isinstance(state, scc.SccState):
        more["cert"] = None
    return replace(state, graph=graph, stats={}, **held, **more)


class Maintainer:
    """Holds a state and applies each micro-batch of a log to it; a batch id seen before is skipped.

    With a store (see state_store()) each batch is committed with its graph, tables and number, only
    buckets of changed edges, vertices and entries being written, and the next batch starts from what
    was committed. A new Maintainer over a store that has versions goes on from the newest. A store
    without keys for the graph only records the state's own tables and can't be gone on from.
    """

    def __init__(self, state, store: StateStore | None = None, how: str = "auto", on_change: Callable[[DataFrame, int], None] | None = None):
        self.state, self.store, self.how, self.on_change = state, store, how, on_change
        self.seen = -1
        self.changes: list[tuple[int, int]] = []
        self.whole = store is not None and {"vertices", "edges"} <= store.keys.keys()
        if self.whole and (known := store.versions()):
            self.state, self.seen = restored(state, store), known[-1]

    def apply_batch(self, log: DataFrame, batch_id: int) -> None:
        if batch_id <= self.seen:
            return
        delta = updates.normalize(self.state.graph, last_per_edge(log))
        delta = Delta(cut(delta.inserts, "stream-ins"), cut(delta.deletes, "stream-del"), cut(delta.new_vertices, "stream-new"))
        self.state, change = policy.maintain(self.state, delta, self.how)
        change = cut(change, "stream-change")
        if self.store is not None:
            self.store.append_delta(change, batch_id)
            touched = {"edges": delta.inserts.unionByName(delta.deletes), "vertices": delta.new_vertices}
            if isinstance(self.state, kws.KwsState) and "touched" in self.state.stats:
                touched["kdist"] = self.state.stats["touched"]
            held = {name: df for name, df in _tables(self.state).items() if name in self.store.keys}
            self.store.commit(held, touched, version=batch_id)
            if self.whole:
                self.state = restored(self.state, self.store)
        if self.on_change is not None:
            self.on_change(change, batch_id)
        self.changes.append((batch_id, change.count()))
        self.seen = batch_id


def maintain(log: DataFrame, maintainer: Maintainer, checkpoint: str, available_now: bool = True, every: str = "1 minute") -> StreamingQuery:
    """Starts the stream; with available_now it ends when all that is there has been applied."""
    writer = log.writeStream.foreachBatch(maintainer.apply_batch).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer.trigger(processingTime=every)).start()
