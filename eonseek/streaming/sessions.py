"""Streams: objects from events by session windows, standing queries, index upkeep by micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState

from ..functions.storage import cut
from ..plans import maintain


def event_stream(spark: SparkSession, folder: str) -> DataFrame:
    """The events of a folder of Parquet files as a stream, with a time zone on their times."""
    schema = spark.read.parquet(folder).schema
    return spark.readStream.schema(schema).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 hour") -> DataFrame:
    """(user_id, t_start, t_end, psi, n_events) of each session, emitted when the watermark has passed it.

    Works alike on a table (all sessions) and on a stream (append: closed ones; events later than `late` are dropped).
    Pauses are counted between whole seconds, as lifespans are; one of the whole gap parts sessions, which Spark's windows would merge.
    """
    e = events.withColumn("ts", F.timestamp_seconds(F.unix_seconds(F.col("ts").cast("timestamp"))))
    e = e.withWatermark("ts", late) if e.isStreaming else e
    named = F.array(F.col("event_type"), F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")), F.concat(F.lit("v:"), F.floor("value").cast("string")))
    by = e.withColumn("_e", F.filter(named, lambda x: x.isNotNull())).groupBy("user_id", F.session_window("ts", f"{gap} -1 microseconds").alias("w"))
    return by.agg(F.min(F.unix_seconds("ts")).alias("t_start"), F.max(F.unix_seconds("ts")).alias("t_end"), F.array_distinct(F.flatten(F.collect_list("_e"))).alias("psi"), F.count("*").alias("n_events")).drop("w")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events without repeats of an id inside the watermark (a table: without any repeats)."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if e.isStreaming else e.dropDuplicates(["event_id"])


def sliding_detection(events: DataFrame, length: str = "2 hours", step: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """(start, event_type, n, users): counts in moving windows, the standing form of a detection query."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    e = e.withWatermark("ts", late) if e.isStreaming else e
    return e.groupBy(F.window("ts", length, step).alias("w"), "event_type").agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("users")).select(F.unix_seconds("w.start").alias("start"), "event_type", "n", "users")


def matches(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, plus the object's columns): arriving objects that standing queries wait for, as a stream-static join on the
    query's first element with the rest verified in place."""
    q = queries.select("qid", "q_start", "q_end", F.array_distinct("psi").alias("q_psi")).where(F.size("q_psi") > 0).withColumn("_e", F.col("q_psi")[0])
    flat = objects.withColumn("_e", F.explode("psi"))
    return flat.join(q, "_e").where("t_start <= q_end AND q_start <= t_end").where(F.expr("forall(q_psi, x -> array_contains(psi, x))")).drop("_e", "q_psi", "q_start", "q_end")


def upkeep(objects: DataFrame, apply: Callable[[DataFrame, int], None], checkpoint: str):
    """Feeds each micro-batch of new objects to `apply(batch, batch_id)`, which inserts it; a batch that is run again after a
    failure has its old id, so that the insert can be made once."""
    return objects.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class IndexKeeper:
    """A maintained index that micro-batches are inserted into, each batch id once, and that compacts itself."""

    def __init__(self, maintained: maintain.Maintained, most: int = maintain.MANY_PARTS):
        self.maintained, self.most, self.seen = maintained, most, set()

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id in self.seen:
            return
        # The batch is the stream's only while the call lasts.
        kept = cut(batch.select("oid", "t_start", "t_end", "psi"))
        if not kept.isEmpty():
            self.maintained = maintain.compact_if_due(maintain.insert(self.maintained, kept), self.most)
        self.seen.add(batch_id)


LAST_SEEN = "user_id long, n_events long, gap_seconds long"


def activity(events: DataFrame, timeout: str = "30 days", late: str = "1 hour") -> DataFrame:
    """(user_id, n_events, gap_seconds): of each user the events so far and the longest pause between two, kept as state across
    micro-batches; a user is forgotten when nothing came for `timeout` of event time.

    Emitted for each user of a micro-batch, in update mode.  State is three numbers a user, whatever the stream's length.
    """
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).where("user_id IS NOT NULL AND ts IS NOT NULL").withWatermark("ts", late)
    ms = int(pd.Timedelta(timeout).total_seconds() * 1000)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        count, last, gap = state.get if state.exists else (0, 0, 0)
        at = np.sort(np.concatenate([f["ts"].astype("datetime64[s]").astype("int64").to_numpy() for f in frames]))
        if count:
            # Late events lie before the last one; they count, but make no pause longer.
            at_new = at[at > last]
            pauses = np.diff(np.concatenate([[last], at_new]))
        else:
            pauses = np.diff(at)
        gap = max([gap, *pauses.tolist()])
        last = max(last, int(at[-1]))
        state.update((count + len(at), last, gap))
        state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs() + 1, last * 1000 + ms))
        yield pd.DataFrame({"user_id": [key[0]], "n_events": [count + len(at)], "gap_seconds": [gap]})

    return e.select("user_id", "ts").groupBy("user_id").applyInPandasWithState(step, LAST_SEEN, "count long, last long, gap long", "update", "EventTimeTimeout")


def late_counts(query) -> int:
    """Rows that a stream dropped for coming behind the watermark, over its recent progress."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])
