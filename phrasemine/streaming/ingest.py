"""New documents and events as streams: index rows against a frozen dictionary, windows, runs that cross batches."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.streaming.stateful_processor import ExpiredTimerInfo, TimerValues

from ..corpus import tokenize
from ..params import MineParams
from ..phrases import prefix_maximal


def follow(spark: SparkSession, path: str, schema: str, per_trigger: int = 16) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def index_new(documents: DataFrame, phrases: DataFrame, out: str, checkpoint: str, p: MineParams = MineParams()) -> StreamingQuery:
    """Prefix-maximal rows of each batch, written under the batch's number: a batch that runs again replaces its own rows."""

    def write(batch: DataFrame, number: int) -> None:
        prefix_maximal(tokenize(batch), phrases, p).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return documents.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Counts of event types in tumbling or sliding windows; events later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def runs_across_batches(events: DataFrame, longest: int = 3) -> DataFrame:
    """(user_id, run, n): runs of event types of up to `longest`, also those that begin in one batch and end in the next. The
    state of a user is the last longest - 1 types."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        tail = list(state.get[0].split(" ")) if state.exists and state.get[0] else []
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        counts: dict[str, int] = {}
        for kind in rows["event_type"]:
            tail.append(kind)
            for n in range(1, min(longest, len(tail)) + 1):
                run = " ".join(tail[-n:])
                counts[run] = counts.get(run, 0) + 1
            tail = tail[-(longest - 1) :] if longest > 1 else []
        state.update((" ".join(tail),))
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "run": list(counts), "n": list(counts.values())})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, run string, n long", "tail string", "append", GroupStateTimeout.NoTimeout)


class TailRuns(StatefulProcessor):
    """The same with the newer state interface: a user's tail is a value that goes when the user has been silent for `keep_ms`, by
    a timer of processing time and, should the timer not come, by the value's time to live."""

    def __init__(self, longest: int = 3, keep_ms: int = 86_400_000) -> None:
        self.longest, self.keep_ms = longest, keep_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.tail = handle.getValueState("tail", "tail string", ttlDurationMs=2 * self.keep_ms)

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues: TimerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        tail = self.tail.get()[0].split(" ") if self.tail.exists() and self.tail.get()[0] else []
        counts: dict[str, int] = {}
        for kind in pd.concat(list(rows)).sort_values(["ts", "event_id"])["event_type"]:
            tail.append(kind)
            for n in range(1, min(self.longest, len(tail)) + 1):
                run = " ".join(tail[-n:])
                counts[run] = counts.get(run, 0) + 1
            tail = tail[-(self.longest - 1) :] if self.longest > 1 else []
        self.tail.update((" ".join(tail),))
        for t in list(self.handle.listTimers()):
            self.handle.deleteTimer(t)
        self.handle.registerTimer(timerValues.getCurrentProcessingTimeInMs() + self.keep_ms)
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "run": list(counts), "n": list(counts.values())})

    def handleExpiredTimer(self, key: tuple, timerValues: TimerValues, expiredTimerInfo: ExpiredTimerInfo) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        self.tail.clear()
        yield pd.DataFrame({"user_id": [], "run": [], "n": []}).astype({"user_id": "int64", "run": "object", "n": "int64"})

    def close(self) -> None:
        pass


def runs_with_timers(events: DataFrame, longest: int = 3, keep_ms: int = 86_400_000) -> DataFrame:
    """Needs the RocksDB state store (spark.sql.streaming.stateStore.providerClass)."""
    return events.groupBy("user_id").transformWithStateInPandas(TailRuns(longest, keep_ms), "user_id long, run string, n long", "append", "ProcessingTime")


def once(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Each event once, though a source sends it again within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def caused(errors: DataFrame, events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Stream to stream: events of the same user up to `within` before each error. Both sides have a watermark and the join a time
    bound, so state is dropped."""
    e = errors.select(F.col("user_id").alias("who"), F.col("ts").alias("at"), F.col("event_id").alias("error_id")).withWatermark("at", late)
    x = events.select("user_id", "ts", "event_id", "event_type").withWatermark("ts", late)
    return e.join(x, F.expr(f"who = user_id and ts <= at and ts >= at - interval {within}")).select("error_id", "event_id", "event_type", "ts", "at")


def dropped_late(query: StreamingQuery) -> int:
    """Rows that came behind the watermark and were dropped, over the batches that the query remembers."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def trending(windows: DataFrame, corpus_supports: DataFrame) -> DataFrame:
    """A standing query: confidence of event types in each window against their supports over all of D (types, sup_global)."""
    return windows.join(corpus_supports, "event_type").withColumn("conf", F.col("n") / F.col("sup_global"))
