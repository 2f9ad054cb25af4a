"""Event-time operators around the bins; each works on a stream and, as its batch twin, on a table."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _late(events: DataFrame, delay: str) -> DataFrame:
    return events.withWatermark("ts", delay) if events.isStreaming else events


def tumbling_windows(events: DataFrame, width: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    w = F.window("ts", width)
    return _late(events, delay).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("events"), F.sum("value").alias("value")).select(F.col("window.start").alias("start"), "event_type", "events", "value")


def sliding_windows(events: DataFrame, width: str = "1 hour", hop: str = "30 minutes", delay: str = "10 minutes") -> DataFrame:
    return _late(events, delay).groupBy(F.window("ts", width, hop)).agg(F.count(F.lit(1)).alias("events")).select(F.col("window.start").alias("start"), "events")


def session_windows(events: DataFrame, gap: str = "30 minutes", delay: str = "10 minutes") -> DataFrame:
    return _late(events, delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "events")


def deduplicated(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return _late(events, delay).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def interval_join(left: DataFrame, right: DataFrame, within: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """Pairs of two streams of one user, the right event after the left one within an interval."""
    a = _late(left, delay).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = (right.withColumnRenamed("ts", "t2").withWatermark("t2", delay) if right.isStreaming else right.withColumnRenamed("ts", "t2")).select(F.col("user_id").alias("u2"), "t2", F.col("event_id").alias("e2"))
    return a.join(b, F.expr(f"u1 = u2 and t2 > t1 and t2 <= t1 + interval {within}")).select("e1", "e2")


def chain_links(events: DataFrame) -> DataFrame:
    """Links from each event to the next of its user: (src, dst, late).

    A user's state is the time and id of its last event and how many came late.  An event that is earlier than the last
    one of a former micro-batch makes no link, as the one it would cut is out already; it is counted in ``late``.
    """

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        at, last, late = state.get if state.exists else (None, None, 0)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        out = []
        for ts, e in zip(rows["ts"].astype("datetime64[us]").astype("int64"), rows["event_id"], strict=True):
            if at is not None and (int(ts), int(e)) < (at, last):
                late += 1
                continue
            if last is not None:
                out.append((last, int(e), late))
            at, last = int(ts), int(e)
        state.update((at, last, late))
        yield pd.DataFrame(out, columns=["src", "dst", "late"], dtype="int64")

    return events.groupBy("user_id").applyInPandasWithState(step, "src long, dst long, late long", "at long, last long, late long", "append", "NoTimeout")
