"""Structured Streaming: edges from an event stream, closed ticks to the forest, windows, sessions and keyed state."""

from __future__ import annotations

import json

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scalar import hour_tick
from ..operators import forest, graph, kernels, links
from ..schema import FOREST, LIVE
from ..session import shared_dir, stored
from ..sources import tables
from ..sources.tables import table

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def _split(spark: SparkSession, d: str, parts: int = 4) -> str:
    """Replays the events table as files in time order, one a batch, by equal shares of its days; the file source takes them in the order in which they were written."""
    path = shared_dir(spark, "events")
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    day = F.floor(F.unix_seconds("ts") / 86400)
    first, last = e.agg(F.min(day), F.max(day)).first()
    part = F.floor((day - (first or 0)) * parts / ((last or 0) - (first or 0) + 1))
    for i in range(parts):
        e.filter(part == i).coalesce(1).write.mode("append").parquet(path)
    return path


def events(spark: SparkSession, d: str) -> DataFrame:
    """The event stream: event time is a timestamp with zone before any watermark."""
    return spark.readStream.schema(EVENT).option("maxFilesPerTrigger", 1).parquet(_split(spark, d)).withWatermark("ts", "1 hour")


def _drain(stream: DataFrame, handle, mode: str = "append") -> None:
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", shared_dir(stream.sparkSession, "stream")).foreachBatch(handle).trigger(availableNow=True).start()
    q.awaitTermination()


class ForestState:
    """The forest as of the last closed tick, fed batch by batch: durable, so that a stream that starts again goes on from its last batch.

    A tick closes when an edge ``delay`` ticks later has come; edges of open ticks wait in a table. Each batch writes a version: the forest, what waits, and
    a manifest with the number of the batch, which is written last; a batch that comes twice is known by its number. Edges of closed ticks are late:
    they are counted and left out, or (``replay``) swept in again from the first tick that they touch. ``close`` takes in what still waits.
    """

    EDGE = "u long, v long, t int"

    def __init__(self, spark: SparkSession, path: str | None = None, delay: int = 0, replay: bool = False):
        self.spark, self.path, self.delay, self.replay = spark, path or shared_dir(spark, "forest-state"), delay, replay
        self.version, self.batch, self.tick, self.seen, self.late, self.has, self.waits = 0, -1, 0, 0, 0, False, False
        if self._exists(f"{self.path}/manifest"):
            held = [json.loads(r[0]) for r in spark.read.text(f"{self.path}/manifest").collect()]  # a line a batch
            for name, value in max(held, key=lambda m: m["version"]).items():
                setattr(self, name, value)

    def _exists(self, path: str) -> bool:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    @property
    def rows(self) -> DataFrame | None:
        return self.spark.read.schema(FOREST).parquet(f"{self.path}/forest-{self.version}") if self.has else None

    @property
    def waiting(self) -> DataFrame:
        got = self.spark.read.schema(self.EDGE)
        return got.parquet(f"{self.path}/open-{self.version}") if self.waits else self.spark.createDataFrame([], self.EDGE)

    def advance(self, edges: DataFrame, batch: int) -> None:
        if batch <= self.batch:
            return
        arrived = stored(edges.select("u", "v", "t").distinct(), "ticks")
        n, since = arrived.filter(F.col("t") <= self.tick).agg(F.count(F.lit(1)), F.min("t")).first()
        top = arrived.agg(F.max("t")).first()[0]
        self._step(arrived, batch, n, since, max(self.seen, top or 0) - self.delay, max(self.seen, top or 0))

    def close(self) -> None:
        """The stream has ended: all ticks are closed."""
        if self.waits:
            self._step(self.spark.createDataFrame([], self.EDGE), self.batch + 1, 0, None, self.seen, self.seen)

    def _step(self, arrived: DataFrame, batch: int, late: int, since: int | None, until: int, seen: int) -> None:
        old, closed = self.rows, max(self.tick, until)
        due = self.waiting.unionByName(arrived.filter(F.col("t") > self.tick))
        rows, swept = old, False
        if late and self.replay and rows is not None:
            rows, swept = forest.append(rows, links.build_links_cc(arrived.filter(F.col("t") <= self.tick)), since), True
        fresh = stored(due.filter(F.col("t") <= closed).distinct(), "closed")
        if not fresh.isEmpty():
            lk = links.build_links_cc(fresh)
            rows, swept = forest.expire(lk) if rows is None else forest.append(stored(rows, "forest") if swept else rows, lk), True
        version = self.version + 1
        if rows is not None:
            rows.write.mode("overwrite").parquet(f"{self.path}/forest-{version}")
        due.filter(F.col("t") > closed).distinct().write.mode("overwrite").parquet(f"{self.path}/open-{version}")
        now = {"version": version, "batch": batch, "tick": closed, "seen": seen, "late": self.late + late, "has": rows is not None, "waits": True}
        self.spark.createDataFrame([(json.dumps(now),)], "manifest string").coalesce(1).write.mode("append").text(f"{self.path}/manifest")
        for name, value in now.items():
            setattr(self, name, value)


def replayed_components(spark: SparkSession, d: str, t_max: int):
    """Historical components over the hand-off graph, swept batch by batch as its edges arrive; files come in no order, a day's delay and replay make up for it."""
    from ..plans.engine import HistoricalComponents, _build_index

    path = shared_dir(spark, "edge-stream")
    e = graph.canonical(tables._handoffs(spark, d).withColumn("t", hour_tick("ts")), "handoff")
    e.repartitionByRange(5, "t").write.parquet(path)
    state = ForestState(spark, delay=24, replay=True)
    stream = spark.readStream.schema("graph string, u long, v long, t int").option("maxFilesPerTrigger", 1).parquet(path)
    _drain(stream, state.advance)
    state.close()
    return HistoricalComponents(state.rows, t_max, _build_index("stab", state.rows, t_max, "dyadic"))


def _collected(stream: DataFrame, mode: str) -> DataFrame:
    spark, path, schema = stream.sparkSession, shared_dir(stream.sparkSession, "sink"), stream.schema
    _drain(stream, lambda batch, n: batch.write.mode("append" if mode == "append" else "overwrite").parquet(path), mode)
    return spark.read.schema(schema).parquet(path)


def daily_counts(spark: SparkSession, d: str) -> DataFrame:
    """Tumbling days per event type, emitted once the watermark has passed them."""
    e = events(spark, d)
    days = e.groupBy("event_type", F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("events"), F.collect_set("user_id").alias("users"))
    return _collected(days.select("event_type", F.floor(F.unix_seconds("w.start") / 86400).alias("day"), "events", F.size("users").cast("long").alias("users")), "append")


def first_seen(spark: SparkSession, d: str) -> DataFrame:
    """Users per event type, each counted once over the stream."""
    e = events(spark, d).dropDuplicates(["event_type", "user_id"])
    return _collected(e.select("event_type", "user_id"), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def running_counts(spark: SparkSession, d: str, mode: str) -> DataFrame:
    """Events per type and the last event id, as of the end of the stream. ``complete``: each batch has the whole result; ``update``: what changed, of which the
    last word of each type holds."""
    path = shared_dir(spark, "sink")
    counts = events(spark, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("events"), F.max("event_id").alias("last_id"))
    _drain(counts, lambda batch, n: batch.withColumn("batch", F.lit(n)).write.mode("overwrite" if mode == "complete" else "append").parquet(path), mode)
    told = spark.read.schema("event_type string, events long, last_id long, batch long").parquet(path)
    last = told.groupBy("event_type").agg(F.max("batch").alias("batch"))
    return told.join(last, ["event_type", "batch"]).select("event_type", "events", "last_id")


def joined_counts(spark: SparkSession, d: str) -> DataFrame:
    """Stream against static table: events per nation of the customer that has the user's number."""
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    j = events(spark, d).join(c, "user_id").select("nation", "event_id")
    return _collected(j, "append").groupBy("nation").agg(F.count(F.lit(1)).alias("events"))


def sessions(spark: SparkSession, d: str) -> DataFrame:
    """Sessions of users (gap of 30 minutes): interval edges between a user and what it did."""
    e = events(spark, d)
    s = e.groupBy("user_id", "event_type", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("events"))
    return _collected(s.select("user_id", "event_type", hour_tick("w.start").alias("a"), hour_tick("w.end").alias("b"), "events"), "append")


def sliding_components(e: DataFrame, width: int, step: int, t_max: int) -> DataFrame:
    """Components of each sliding window of ticks, each edge dealt to the windows that hold it."""
    from ..operators.models import components

    first = F.greatest(F.lit(0), F.ceil((F.col("t") - width) / step)).cast("long")
    last = F.floor((F.col("t") - 1) / step).cast("long")
    dealt = e.withColumn("qid", F.explode(F.sequence(first, last))).filter(F.col("qid") * step + width <= t_max)
    return components(dealt.select("qid", "u", "v").distinct())


def stateful_forest(spark: SparkSession, d: str) -> DataFrame:
    """(event_type, u, v, t, tau): the forest of the hand-offs of each event type, kept as keyed state over the stream.

    The state is the live forest and the last user, at most a link per user. Links that leave are emitted with tau as they go, the live ones at
    the end. Events come in time order, and no tick is in two batches."""
    e = events(spark, d).withColumn("tick", hour_tick("ts"))

    def update(key, frames, state):
        held, last, number = state.get if state.exists else ([], None, 0)
        p = pd.concat(list(frames)).sort_values(["ts", "event_id"], kind="stable")  # a batch comes in several frames, in no order
        user = p.user_id.to_numpy().astype(np.int64)
        before = np.concatenate([[user[0] if last is None else last], user[:-1]])
        fresh = pd.DataFrame({"u": np.minimum(user, before), "v": np.maximum(user, before), "t": p.tick.to_numpy().astype(np.int64)})[user != before].drop_duplicates()
        old = pd.DataFrame([tuple(x) for x in held], columns=["u", "v", "t"]).astype("int64")
        arrived = pd.concat([forest._arrive(x.assign(t1=x.t, t2=x.t)) for x in (old, fresh)])
        ids, (a, b) = kernels.dense(arrived.u.to_numpy(), arrived.v.to_numpy())
        gone = kernels.sweep(len(ids), a, b, forest._strength(arrived))
        t = arrived.t.to_numpy()
        tau = np.where(gone == kernels.NONE, LIVE, np.where(gone == kernels.REJECTED, -1, t[np.maximum(gone, 0)] - 1))
        out = arrived.assign(event_type=key[0], tau=tau, number=number + 1)[tau >= t]
        live = out[out.tau == LIVE]
        state.update((list(zip(live.u.tolist(), live.v.tolist(), live.t.tolist())), int(user[-1]), number + 1))
        yield out[["event_type", "u", "v", "t", "tau", "number"]]

    kept = e.select("event_id", "ts", "user_id", "event_type", "tick").groupBy("event_type").applyInPandasWithState(
        update, "event_type string, u long, v long, t int, tau int, number int", "links array<struct<u:long,v:long,t:long>>, last long, number int", "append", "NoTimeout"
    )
    out = _collected(kept, "append")
    # Live links are said with every batch: the last word of each event type holds.
    final = out.groupBy("event_type").agg(F.max("number").alias("final"))
    return out.join(final, "event_type").filter((F.col("tau") < LIVE) | (F.col("number") == F.col("final"))).select("event_type", "u", "v", "t", "tau")
