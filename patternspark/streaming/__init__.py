"""Matching over streams of edges: deltas, temporal pairs, windowed counts, open matches."""

from __future__ import annotations

import threading
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def edge_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of a folder as edges (event_id, ts, user_id, event_type, value); times get the session's zone for watermarks."""
    rows = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def match_delta(stream: DataFrame, bindings: DataFrame, on: dict[str, str]) -> DataFrame:
    """New edges joined with the static bindings of the rest of a pattern: stream column -> binding column."""
    right = bindings.select(*(F.col(c).alias(f"_b_{c}") for c in bindings.columns))
    cond = F.lit(True)
    for s, b in on.items():
        cond = cond & (stream[s] == right[f"_b_{b}"])
    return stream.join(right, cond).select(*stream.columns, *(F.col(f"_b_{c}").alias(c if c not in stream.columns else f"{c}_bound") for c in bindings.columns))


def temporal_pair(first: DataFrame, second: DataFrame, key: str, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """Two edges of one key, the second after the first and within a bound; state older than the watermark goes."""
    a = first.withWatermark("ts", watermark).select(F.col("event_id").alias("first_id"), F.col(key).alias("first_key"), F.col("ts").alias("first_ts"))
    b = second.withWatermark("ts", watermark).select(F.col("event_id").alias("second_id"), F.col(key).alias("second_key"), F.col("ts").alias("second_ts"))
    return a.join(b, F.expr(f"first_key = second_key AND second_ts > first_ts AND second_ts <= first_ts + INTERVAL {within}"))


def window_counts(df: DataFrame, kind: str, size: str, slide_or_gap: str | None = None, by: str = "event_type", watermark: str = "1 day") -> DataFrame:
    """Counts of tumbling, sliding or session windows; rows later than the watermark are dropped and counted by Spark."""
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide_or_gap), "session": lambda: F.session_window("ts", slide_or_gap or size)}[kind]()
    marked = df.withWatermark("ts", watermark) if df.isStreaming else df
    return marked.groupBy(w.alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n")


def open_matches(df: DataFrame, key: str, first: str, second: str, ttl_ms: int = 3_600_000, watermark: str = "2 hours") -> DataFrame:
    """Pairs (first-type event, later second-type event) by key; all open first events are state.

    The state of a key goes once the watermark passes its last first event by ``ttl_ms``: event time, so a replay gives the same.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values(["ms", "event_id"])
        held, last = ([int(x) for x in state.get[0]], int(state.get[1])) if state.exists else ([], 0)
        out = []
        for event, kind, ms in zip(rows["event_id"], rows["event_type"], rows["ms"], strict=True):
            if kind == first:
                held.append(int(event))
                last = max(last, int(ms))
            elif kind == second:
                out += [(int(k[0]), x, int(event)) for x in held]
        if held:
            state.update((held, last))
            state.setTimeoutTimestamp(max(last + ttl_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["key", "first_id", "second_id"])

    rows = df.withWatermark("ts", watermark).where(F.col("event_type").isin(first, second)).select(key, "event_id", "event_type", "ts", F.unix_millis("ts").alias("ms"))
    return rows.groupBy(key).applyInPandasWithState(run, "key bigint, first_id bigint, second_id bigint", "held array<bigint>, last bigint", "append", GroupStateTimeout.EventTimeTimeout)


def run_available(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Process what is there, then give the final state as a table."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)


class LateRows(StreamingQueryListener):
    """Rows dropped behind the watermark, by query name: summed over every progress report, not only those Spark keeps.

    Counted where the stateful operator meets them: an aggregation has merged the rows of one window and key of a task by then.
    """

    def __init__(self) -> None:
        self.rows: dict[str, int] = {}
        self.names: dict[str, str] = {}
        self.ended: dict[str, threading.Event] = {}

    def end_of(self, name: str) -> threading.Event:
        return self.ended.setdefault(name, threading.Event())

    def onQueryStarted(self, event) -> None:  # noqa: N802  Spark's names
        self.names[str(event.runId)] = event.name
        self.rows.setdefault(event.name, 0)

    def onQueryProgress(self, event) -> None:  # noqa: N802
        name = event.progress.name
        self.rows[name] = self.rows.get(name, 0) + sum(s.numRowsDroppedByWatermark for s in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None:  # noqa: N802
        pass

    def onQueryTerminated(self, event) -> None:  # noqa: N802
        self.end_of(self.names.pop(str(event.runId), "")).set()


def run_counting_late(stream: DataFrame, name: str, mode: str = "append", wait_s: float = 30) -> tuple[DataFrame, int]:
    """``run_available`` and the number of late rows that were dropped on the way."""
    late, streams = LateRows(), stream.sparkSession.streams
    streams.addListener(late)
    try:
        out = run_available(stream, name, mode)
        if not late.end_of(name).wait(wait_s):
            raise TimeoutError(f"no report of the end of {name}")
    finally:
        streams.removeListener(late)
    return out, late.rows[name]
