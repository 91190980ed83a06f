"""Event streams: windows, sessions, late and repeated rows, joins in time, and state by user."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle


def timed(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Event times as instants with a watermark ``late`` behind; times without a zone are read in the session's. A frame that is marked already stays as it is: a stream has one watermark for each column, which its first step sets."""
    if "EventTimeWatermark" in events._jdf.queryExecution().analyzed().toString():
        return events
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def windowed_counts(events: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events by type in tumbling windows, or sliding ones; rows later than ``late`` are left out when a window is final."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return timed(events, late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    """Each user's sessions as sentences, in order of time."""
    seq = F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type")))
    own = timed(events, late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(seq.alias("s"))
    return own.select(F.col("user_id").alias("doc_id"), F.col("w.start").alias("start"), F.transform("s", lambda x: x["event_type"]).alias("tokens"))


def recent(events: DataFrame, seconds: int) -> DataFrame:
    """The events with how many of their user's fell in the last seconds up to them, and their values' sum."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-seconds * 1_000_000, 0)
    return events.withColumns({"n_before": F.count("*").over(w), "total": F.sum("value").over(w)})


def session_edges(events: DataFrame, gap: str) -> DataFrame:
    """``user_id, event_id, first_type, second_type, last_type`` of each event's session."""
    by_time = Window.partitionBy("user_id").orderBy("ts", "event_id")
    new = F.when(F.col("ts") < F.lag("ts").over(by_time) + F.expr(f"INTERVAL {gap}"), 0).otherwise(1)
    told = events.withColumn("new", new).withColumn("session", F.sum("new").over(by_time.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    w = Window.partitionBy("user_id", "session").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return told.select("user_id", "event_id", F.first("event_type").over(w).alias("first_type"), F.nth_value("event_type", 2).over(w).alias("second_type"), F.last("event_type").over(w).alias("last_type"))


def once(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Without repeats of an id within the watermark."""
    return timed(events, late).dropDuplicatesWithinWatermark(["event_id"])


def followed(events: DataFrame, first: str, then: str, within: str, late: str = "1 hour") -> DataFrame:
    """Pairs of a user's events, the second within some time of the first."""
    events = timed(events, late)
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    near = F.expr(f"user_a = user_b AND ts_b >= ts_a AND ts_b <= ts_a + INTERVAL {within}")
    return a.join(b, near).select(F.col("user_a").alias("user_id"), "id_a", "id_b", "ts_a", "ts_b")


class LastEvents(StatefulProcessor):
    """For each user the last ``order - 1`` events: every new one gives a window, across batches."""

    def __init__(self, order: int = 3):
        self.order = order

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("last", "words string")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        had = self.state.get()
        words = had[0].split("\n") if had else ["<s>"] * (self.order - 1)
        for pdf in rows:
            out = []
            for w in pdf.sort_values(["ts", "event_id"])["event_type"]:
                out.append((key[0], " ".join([*words, w])))
                words = [*words, w][1:]
            yield pd.DataFrame(out, columns=["user_id", "gram"])
        self.state.update(("\n".join(words),))

    def close(self) -> None:
        pass


def windows_by_user(events: DataFrame, order: int = 3) -> DataFrame:
    """``user_id, gram`` of each event with those before it (needs the RocksDB state store)."""
    return events.groupBy("user_id").transformWithStateInPandas(LastEvents(order), "user_id long, gram string", "Append", "None")
