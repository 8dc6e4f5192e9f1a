"""Streams of optimizer steps (trace, event_id, ts, name): rates, bursts, loop alarms, delivery.

Every function takes and gives unbounded DataFrames; run on all rows at once they
give what the batch operators give. State is kept by trace and bounded by the
watermark.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

STEP = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def read_steps(spark: SparkSession, path: str, files_per_trigger: int = 1, late: str = "1 day") -> DataFrame:
    """Steps from a folder of parquet files with the columns of `events`."""
    rows = spark.readStream.schema(STEP).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.select(F.col("user_id").alias("trace"), "event_id", "ts", F.col("event_type").alias("name")).withWatermark("ts", late)


def rates(steps: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Steps by name in tumbling or sliding windows."""
    return steps.groupBy(F.window("ts", size, slide or size), "name").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), "name", "n")


def bursts(steps: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Sessions of a trace: steps with no longer pause than `gap`."""
    return steps.groupBy("trace", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("trace", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def delivered_once(steps: DataFrame) -> DataFrame:
    """Without steps that were sent again within the watermark."""
    return steps.dropDuplicatesWithinWatermark(["event_id"])


def with_kinds(steps: DataFrame, kinds: DataFrame) -> DataFrame:
    """Steps joined with a static table (name, ...) of step kinds."""
    return steps.join(kinds, "name", "left")


def spans(entered: DataFrame, left: DataFrame, within: str = "1 hour") -> DataFrame:
    """Enter marks (trace, step, entered) with exit marks (trace, step, left) that follow within a time; both streams have watermarks."""
    a, b = entered.alias("a"), left.alias("b")
    return a.join(b, F.expr(f"a.trace = b.trace and a.step = b.step and b.left >= a.entered and b.left <= a.entered + interval {within}")).select("a.trace", "a.step", "entered", "left")


def loop_alarms(steps: DataFrame, least: int = 3, idle: str = "7 days") -> DataFrame:
    """(trace, name, n, first, last): each run of at least `least` equal steps, when another step
    ends it or, for a trace that falls silent, when its time is over. Steps of a batch are put in
    order of time; the state of a trace is its last run."""
    wait = int(pd.Timedelta(idle).total_seconds() * 1000)

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        out = []
        name, n, first, last = state.get if state.exists else (None, 0, 0, 0)

        def close():
            if n >= least:
                out.append((key[0], name, n, first, last))

        if state.hasTimedOut:
            close()
            state.remove()
        else:
            rows = pd.concat(frames).sort_values(["ts", "event_id"])
            for r in rows.itertuples():
                if r.name == name and n:
                    n, last = n + 1, r.event_id
                else:
                    close()
                    name, n, first, last = r.name, 1, r.event_id, r.event_id
            state.update((name, n, first, last))
            state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs(), int(rows["ts"].max().timestamp() * 1000)) + wait)
        yield pd.DataFrame(out, columns=["trace", "name", "n", "first", "last"])

    return steps.select("trace", "event_id", "ts", "name").groupBy("trace").applyInPandasWithState(
        run, "trace bigint, name string, n bigint, first bigint, last bigint", "name string, n bigint, first bigint, last bigint", "append", GroupStateTimeout.EventTimeTimeout
    )


def append_once(path: str):
    """A foreachBatch function that writes each batch to a folder of its own: done again, it replaces it."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write
