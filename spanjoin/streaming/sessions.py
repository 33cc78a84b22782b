"""Streams: sessions as intervals, an index kept up to date, late rows counted."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StreamingQuery

from spanjoin.operators.encode import encode_prose
from spanjoin.operators.layouts import refresh_index

EVENTS = "event_id BIGINT, ts TIMESTAMP, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """``user_id, start, end, events`` of each session once the watermark has passed it; batch input works alike."""
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    grouped = marked.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("events"))
    return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events")


_OPEN = "start timestamp, last timestamp, events long"
SESSIONS = "user_id long, start timestamp, end timestamp, events long"


class OpenSessions(StatefulProcessor):
    """Sessions of one user as intervals that are still open, with a timer for the end of each.

    A row opens an interval or is merged with those that it touches, in any order of arrival; an
    interval is given out when the watermark passes its last row by the gap.
    """

    def __init__(self, gap_seconds: int):
        self.gap = pd.Timedelta(seconds=gap_seconds)

    def init(self, handle) -> None:
        self.handle, self.open = handle, handle.getListState("open", _OPEN)

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803  names of Spark
        spans = [(pd.Timestamp(a), pd.Timestamp(b), n) for a, b, n in self.open.get()] if self.open.exists() else []
        for frame in rows:
            spans += [(ts, ts, 1) for ts in pd.to_datetime(frame["ts"])]
        merged: list[list] = []
        for start, last, n in sorted(spans):
            if merged and start - merged[-1][1] <= self.gap:
                merged[-1][1], merged[-1][2] = max(merged[-1][1], last), merged[-1][2] + n
            else:
                merged.append([start, last, n])
        self.open.put([tuple(x) for x in merged])
        for _, last, _ in merged:
            self.handle.registerTimer(int((last + self.gap).timestamp() * 1000))
        yield from ()  # sessions are given out by their timers

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        now = pd.Timestamp(timerValues.getCurrentWatermarkInMs(), unit="ms")
        spans = [(pd.Timestamp(a), pd.Timestamp(b), n) for a, b, n in self.open.get()]
        ended, kept = ([x for x in spans if (x[1] + self.gap <= now) == over] for over in (True, False))
        if kept:
            self.open.put(kept)
        else:
            self.open.clear()
        if ended:
            yield pd.DataFrame([(key[0], a, b + self.gap, n) for a, b, n in ended], columns=["user_id", "start", "end", "events"])

    def close(self) -> None:
        pass


def sessions_by_state(events: DataFrame, gap_seconds: int = 1800, late: str = "1 hour") -> DataFrame:
    """``sessions`` by a stateful operator of our own; a stream needs the state store that keeps lists (RocksDB)."""
    return (
        events.withWatermark("ts", late).groupBy("user_id")
        .transformWithStateInPandas(OpenSessions(gap_seconds), SESSIONS, outputMode="Append", timeMode="EventTime", eventTimeColumnName="")
    )


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    return marked.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    return marked.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event id once, within the watermark on a stream."""
    if events.isStreaming:
        return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def with_table(events: DataFrame, table: DataFrame, on: str = "user_id") -> DataFrame:
    """Stream-static join: postings or events beside a relational table."""
    return events.join(table, on)


def inside_sessions(spans: DataFrame, events: DataFrame, late: str = "1 hour", longest: str = "1 day") -> DataFrame:
    """Interval join of session spans and events of the same user: containment over time, from start to before the end.

    On a stream ``longest`` bounds the state: it has to cover the longest session, events later in one are lost.  Batch input needs no bound.
    """
    e = events.withWatermark("ts", late) if events.isStreaming else events
    s = spans.withWatermark("start", late) if spans.isStreaming else spans
    e = e.select(F.col("user_id").alias("e_user"), "event_id", "ts", "event_type")
    inside = (F.col("user_id") == F.col("e_user")) & (F.col("ts") >= F.col("start")) & (F.col("ts") < F.col("end"))
    if spans.isStreaming or events.isStreaming:
        inside &= F.col("ts") <= F.col("start") + F.expr(f"INTERVAL {longest}")
    return s.join(e, inside).drop("e_user")


def run_to_end(stream: DataFrame, write: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Process everything that is there now, then stop; the checkpoint makes a restart go on where it ended."""
    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def dropped_late(query: StreamingQuery) -> int:
    """Rows that state operators dropped behind the watermark, over the query's recent batches."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def keep_index(documents: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Word postings of a document stream: each batch replaces the postings of its documents.

    Versions are written side by side under ``path`` by batch number, so a repeated batch overwrites its own.
    """
    spark = documents.sparkSession

    def apply(batch: DataFrame, number: int) -> None:
        fresh = encode_prose(batch.dropDuplicates(["doc_id"])).words
        before = spark.read.parquet(f"{path}/v{number - 1}") if number else fresh.limit(0)
        refresh_index(before, fresh).write.mode("overwrite").parquet(f"{path}/v{number}")

    return run_to_end(documents, apply, checkpoint)
