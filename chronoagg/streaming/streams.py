"""Structured Streaming: event-time windows, live intervals, incremental constant intervals.

Streams here replay the events table through the file source until it is used up (available now) and
write Parquet, so that a query can return what they wrote. Ordered results hold below the watermark only;
rows later than it are dropped.
"""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronoagg.sources.load import table


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh folder in what the cluster shares (spark.checkpoint.dir), or a local one where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        base = "file://" + os.path.join(tempfile.gettempdir(), "chronoagg-streams")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def read_events(spark: SparkSession, sf_dir: str, max_files: int | None = None) -> DataFrame:
    """The events table as a stream with its known schema; `ts` becomes a TIMESTAMP for event time."""
    schema = table(spark, sf_dir, "events").schema
    reader = spark.readStream.schema(schema)
    if max_files:
        reader = reader.option("maxFilesPerTrigger", max_files)
    # A glob of one name: the file source takes folders and patterns.
    stream = reader.parquet(f"{sf_dir}/events.parque[t]")
    return stream.withColumn("at", F.timestamp_micros(F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), F.col("ts"))))


def replayed(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream to its end and return what it wrote."""
    spark = stream.sparkSession
    out, state = scratch(spark, name), scratch(spark, f"{name}-state")
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def upserted(stream: DataFrame, keys, name: str) -> DataFrame:
    """Update mode through foreachBatch: each batch's changed rows are written with the batch's number, the
    latest of a key wins."""
    spark = stream.sparkSession
    out, state = scratch(spark, name), scratch(spark, f"{name}-state")

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(f"{out}/*")
    rest = [c for c in stream.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "_batch").alias("_l")).select(*keys, *(F.col(f"_l.{c}").alias(c) for c in rest))


def tumbling(events: DataFrame, width: str, delay: str = "1 hour") -> DataFrame:
    w = events.withWatermark("at", delay).groupBy(F.window("at", width), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.unix_micros("window.start").alias("begin"), F.unix_micros("window.end").alias("end"), "event_type", "n")


def sliding(events: DataFrame, width: str, slide: str, delay: str = "1 hour") -> DataFrame:
    w = events.withWatermark("at", delay).groupBy(F.window("at", width, slide)).agg(F.count("*").alias("n"))
    return w.select(F.unix_micros("window.start").alias("begin"), F.unix_micros("window.end").alias("end"), "n")


def sessions(events: DataFrame, gap: str, delay: str = "1 hour") -> DataFrame:
    w = events.withWatermark("at", delay).groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.unix_micros("session_window.start").alias("begin"), F.unix_micros("session_window.end").alias("end"), "n")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"])


def held(events: DataFrame) -> DataFrame:
    """Each event as an interval: begin, end in microseconds and seconds held."""
    s = F.unix_micros("at")
    return events.select("event_id", "user_id", "event_type", "at", s.alias("s"), (s + F.round(F.col("value") * 60).cast("long") * 1_000_000).alias("e"))


def live_states(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Per user [previous event, this event), in order of time and not of arrival.

    State of a user: the last event emitted from, and events that the watermark has not passed, among which
    late ones still find their place. An event that is passed ends the stretch before it; what comes
    behind the watermark is dropped.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        last = kind = None
        held = []
        if state.exists:
            last, kind, at, names = state.get
            held = list(zip(at, names))
        mark = state.getCurrentWatermarkMs() * 1000
        for f in frames:
            held += [x for x in zip(f["s"].tolist(), f["event_type"].tolist()) if last is None or x[0] >= last]
        held.sort(key=lambda x: (x[0], x[1] or ""))
        out, n = [], 0
        while n < len(held) and held[n][0] <= mark:
            t, name = held[n]
            if last is not None:
                out.append((key[0], last, t, kind))
            last, kind, n = t, name, n + 1
        held = held[n:]
        state.update((last, kind, [t for t, _ in held], [name for _, name in held]))
        if held:
            state.setTimeoutTimestamp(max(held[0][0] // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["user_id", "begin", "end", "event_type"])

    rows = events.withWatermark("at", delay).select("user_id", F.unix_micros("at").alias("s"), "event_type", "at")
    kinds = "last long, kind string, at array<long>, names array<string>"
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, begin long, end long, event_type string", kinds, "append", GroupStateTimeout.EventTimeTimeout)


def incremental(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Constant intervals of the rows alive, for each event type, emitted while the stream runs.

    State of a group: net changes at ticks that can still change, and the count before them. A stretch
    is emitted once the watermark has passed its end; ticks behind it are dropped, so state is as large as
    what is alive. Rows that begin behind what was emitted are late and dropped.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        ticks, alive, done = ({}, 0, None)
        if state.exists:
            at, net, alive, done = state.get
            ticks = dict(zip(at, net))
        for f in frames:
            for s, e in zip(f["s"].tolist(), f["e"].tolist()):
                if s < e and (done is None or s >= done):
                    ticks[s] = ticks.get(s, 0) + 1
                    ticks[e] = ticks.get(e, 0) - 1
        mark = state.getCurrentWatermarkMs() * 1000
        out, order = [], sorted(ticks)
        n, begin = alive, done
        kept = {}
        for i, t in enumerate(order):
            if t > mark:
                kept = {x: ticks[x] for x in order[i:]}
                break
            if n and begin is not None and begin < t:
                out.append((key[0], begin, t, n))
            n, begin = n + ticks[t], t
        state.update((list(kept), list(kept.values()), n, begin))
        if kept:
            state.setTimeoutTimestamp(max(min(kept) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["event_type", "begin", "end", "n"])

    rows = held(events).withWatermark("at", delay)
    return rows.groupBy("event_type").applyInPandasWithState(step, "event_type string, begin long, end long, n long", "ticks array<long>, net array<long>, alive long, done long", "append", GroupStateTimeout.EventTimeTimeout)


def interval_join(events: DataFrame, delay: str = "1 hour", reach: str = "6 hours") -> DataFrame:
    """Stream-stream join: a user's events of type `view` and later ones of type `click` within `reach`."""
    a = events.filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("at").alias("viewed")).withWatermark("viewed", delay)
    b = events.filter("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("at").alias("clicked")).withWatermark("clicked", delay)
    return a.join(b, F.expr(f"user_id = u AND clicked >= viewed AND clicked <= viewed + INTERVAL {reach}")).select("user_id", "view_id", "click_id")
