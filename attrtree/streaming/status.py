"""Operators on streams of status records (event_id, ts, user_id, event_type, value, props)."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LATE = "10 minutes"


def _marked(records: DataFrame, late: str) -> DataFrame:
    return records.withWatermark("ts", late) if records.isStreaming else records


def late_reports(progress: Iterable[dict]) -> int:
    """What came behind the watermark and was left out, over a query's progress reports (query.recentProgress).

    Spark counts after the map tasks have added up: one for each group of a window operator in a task, so fewer than the reports themselves
    where several of one group are late at once. The watermark in question is that of the batch before.
    """
    return sum(int(o.get("numRowsDroppedByWatermark") or 0) for p in progress for o in p["stateOperators"])


def latest_state(records: DataFrame) -> DataFrame:
    """The last report of each client (update mode on streams)."""
    return records.groupBy("user_id").agg(F.max_by("event_type", F.struct("ts", "event_id")).alias("state"), F.max("ts").alias("at"))


def op_windows(records: DataFrame, size: str = "1 day", late: str = LATE) -> DataFrame:
    """Calls and mean response of each operation in tumbling windows."""
    return _marked(records, late).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("calls"), F.avg("value").alias("mean_value")).select(F.col("w.start").alias("window_start"), "event_type", "calls", "mean_value")


def load_windows(records: DataFrame, size: str = "6 hours", slide: str = "3 hours", late: str = LATE) -> DataFrame:
    """Reports in sliding windows."""
    return _marked(records, late).groupBy(F.window("ts", size, slide).alias("w")).agg(F.count("*").alias("calls")).select(F.col("w.start").alias("window_start"), "calls")


def client_sessions(records: DataFrame, gap: str = "6 hours", late: str = LATE) -> DataFrame:
    """Runs of one client's reports without a longer gap."""
    return _marked(records, late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("reports")).select("user_id", F.col("w.start").alias("began"), "reports")


def without_duplicates(records: DataFrame, late: str = LATE) -> DataFrame:
    return records.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if records.isStreaming else records.dropDuplicates(["event_id"])


def streaming_counts(rows: DataFrame, attr: str, label: str) -> DataFrame:
    """Count matrix of an insert-only stream (complete or update mode): counts only ever add up."""
    return rows.groupBy(F.lit(attr).alias("attr"), F.col(attr).cast("string").alias("value"), F.col(label).cast("string").alias("cls")).agg(F.count("*").alias("cnt"))


def job_states(records: DataFrame, silent: str = "1 day") -> DataFrame:
    """(user_id, state, reports) by a state machine over the reports; a client without a report for `silent`
    (by the reports' own time) is lost.

    signup: READY, click: RUNNING, purchase: FINISHED, error: ERROR; view changes nothing. FINISHED and ERROR are left by a signup only.
    """
    limit = int(pd.Timedelta(silent).total_seconds() * 1000)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            _, n = state.get
            state.remove()
            yield pd.DataFrame([(key[0], "LOST", n)], columns=["user_id", "state", "reports"])
            return
        (now, n), last = state.get if state.exists else ("NONE", 0), 0
        for frame in frames:
            for r in frame.sort_values(["ts", "event_id"]).itertuples():
                goal = {"signup": "READY", "click": "RUNNING", "purchase": "FINISHED", "error": "ERROR"}.get(r.event_type)
                n += 1
                if goal and (goal == "READY" or now in ("READY", "RUNNING", "NONE")):
                    now = goal
            last = max(last, int(frame["ts"].max().timestamp() * 1000))
        state.update((now, n))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + limit)
        yield pd.DataFrame([(key[0], now, n)], columns=["user_id", "state", "reports"])

    return records.select("event_id", "ts", "user_id", "event_type").withWatermark("ts", LATE).groupBy("user_id").applyInPandasWithState(step, "user_id long, state string, reports long", "state string, reports long", "update", "EventTimeTimeout")
