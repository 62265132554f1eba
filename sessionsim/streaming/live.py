"""Live sessions from an event stream: windows with a watermark, per-user sessions as keyed state, and one search per micro-batch."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.bounded import BoundedSearch

EVENTS_NTZ = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"
ACTIONS = "user_id bigint, session_no int, t int, ts timestamp, kind string, value double, k int"
STATE = "session_no int, t int, last timestamp"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """The event log as a stream of files, with the time as an instant; a single file is named by a pattern."""
    reader = spark.readStream.schema(EVENTS_NTZ)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_counts(events: DataFrame, late: str = "3 hours", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Actions by kind in tumbling or sliding windows; events later than the watermark are dropped, repeated ones counted once."""
    once = events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return once.groupBy(window, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def session_windows(events: DataFrame, gap: str = "24 hours", late: str = "3 hours") -> DataFrame:
    """Sessions by gap, as the streaming engine merges them."""
    rows = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.col("session_window.start").alias("started"), "n")


def live_actions(events: DataFrame, gap_hours: float = 24.0, late: str = "3 hours") -> DataFrame:
    """Every action with its number in its user's live session. State per user is three values; it goes when the session's gap has passed in event time."""
    gap = pd.Timedelta(hours=gap_hours)

    def follow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        number, t, last = state.get if state.exists else (0, 0, None)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        out = []
        for row in rows.itertuples(index=False):
            if last is None or row.ts - pd.Timestamp(last) > gap:
                number, t = number + 1, 0
            t += 1
            last = row.ts if last is None else max(pd.Timestamp(last), row.ts)
            out.append((key[0], number, t, row.ts, row.event_type, row.value, row.k))
        state.update((number, t, last.to_pydatetime() if hasattr(last, "to_pydatetime") else last))
        state.setTimeoutTimestamp(int((pd.Timestamp(last) + 30 * gap).timestamp() * 1000))
        yield pd.DataFrame(out, columns=["user_id", "session_no", "t", "ts", "kind", "value", "k"])

    rows = events.withWatermark("ts", late).withColumn("k", F.from_json("props", "k INT")["k"]).select("user_id", "event_id", "ts", "event_type", "value", "k")
    return rows.groupBy("user_id").applyInPandasWithState(follow, ACTIONS, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def enriched(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join with the customer a user is."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id")


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "3 hours") -> DataFrame:
    """Stream-stream interval join: events of one kind followed by another of the same user within a time."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("first_user"), F.col("ts").alias("first_ts"), F.col("event_id").alias("first_id")).withWatermark("first_ts", late)
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("then_user"), F.col("ts").alias("then_ts"), F.col("event_id").alias("then_id")).withWatermark("then_ts", late)
    return a.join(b, F.expr(f"first_user = then_user AND then_ts > first_ts AND then_ts <= first_ts + INTERVAL {within}"))


def answers(actions: DataFrame, search: BoundedSearch, keep: Callable[[DataFrame, int], None], idle_ops: int = 0):
    """A sink that searches once for each new action of each user, in order, and uses the time after a batch to catch up."""

    def batch(rows: DataFrame, number: int) -> None:
        rows = rows.withColumn("turn", F.row_number().over(Window.partitionBy("user").orderBy("at"))).persist()
        for turn in range(1, (rows.agg(F.max("turn")).first()[0] or 0) + 1):
            keep(search.act(rows.where(F.col("turn") == turn).select("user", "payload")), number)
        rows.unpersist()
        search.idle(idle_ops)

    return actions.writeStream.foreachBatch(batch)


def shared_folder(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="stream")
    return f"{base}/stream-{uuid.uuid4()}"


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there, and return what it wrote: Parquet in append mode, or the last state of an aggregate."""
    spark = stream.sparkSession
    base = shared_folder(spark)
    out = f"{base}/out"
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", out)
    else:

        def replace(rows: DataFrame, number: int) -> None:
            rows.write.mode("overwrite").parquet(out)

        writer = stream.writeStream.foreachBatch(replace)
    query = writer.outputMode(mode).option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)
