"""Structured Streaming forms: versions as event-time windows, change logs, keyed last state."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .classify import exact_diff
from .sources import SCHEMAS
from .storage import shared_dir


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of event files; ``ts`` becomes an instant, for watermarks take no zoneless time."""
    schema = T.StructType([T.StructField(n, t) for n, t in SCHEMAS["events"]])
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def split_events(spark: SparkSession, sf_dir: str, parts: int = 4) -> str:
    """The events as ``parts`` ordered files in the shared folder: an event source for tests and demos."""
    folder = f"{shared_dir(spark)}/events-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    most = events.agg(F.max("event_id")).first()[0]
    for k in range(parts):  # one after the other: the file source goes by the files' times
        part = events.filter((F.col("event_id") * parts >= k * (most + 1)) & (F.col("event_id") * parts < (k + 1) * (most + 1)))
        part.coalesce(1).write.mode("append").parquet(folder)
    return folder


def drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming query over all that is available and returns what it put out, as a batch table.

    Every micro-batch is written to the shared folder by its number, so a batch that is run twice overwrites itself.
    """
    spark = df.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    schema = df.schema

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(keep).start()
    q.awaitTermination()
    spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{base}/out/batch=-1")
    return spark.read.schema(schema).parquet(f"{base}/out").select(*[f.name for f in schema])


def tumbling(events: DataFrame, width: str = "1 day", lateness: str = "1 hour") -> DataFrame:
    """(v, users, events) per closed window: a version is a window, its entities the users seen."""
    w = events.withWatermark("ts", lateness).groupBy(F.window("ts", width).alias("w")).agg(F.approx_count_distinct("user_id").alias("users"), F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("v"), "users", "n")


def sliding(events: DataFrame, width: str = "2 days", slide: str = "1 day", lateness: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", lateness).groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("v"), "n")


def sessions(events: DataFrame, gap: str = "6 hours", lateness: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", lateness).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("w.start").alias("from_ts"), F.col("w.end").alias("to_ts"), "n")


def deduplicated(events: DataFrame, horizon: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["event_id"])


def with_static(events: DataFrame, table: DataFrame, on: str) -> DataFrame:
    return events.join(table, on)


def followed(events: DataFrame, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """(user_id, a, b): an event of one kind and, within the interval, one of another kind by the same user."""
    side = lambda kind, x: events.filter(F.col("event_type") == kind).select(F.col("user_id").alias(f"user_{x}"), F.col("event_id").alias(x), F.col("ts").alias(f"ts_{x}")).withWatermark(f"ts_{x}", "1 hour")
    on = (F.col("user_a") == F.col("user_b")) & (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"interval {within}"))
    return side(first, "a").join(side(then, "b"), on).select(F.col("user_a").alias("user_id"), "a", "b")


def last_state(events: DataFrame, silent_ms: int = 5 * 86_400_000) -> DataFrame:
    """(user_id, change, state): remain, update or add by the last state of a user; delete after silence.

    One row of state per user, dropped on the event-time time-out.
    """
    out = "user_id long, change string, state string"

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            last = state.get[0]
            state.remove()
            yield pd.DataFrame([(key[0], "delete", last)], columns=["user_id", "change", "state"])
            return
        rows = pd.concat(list(frames)).sort_values("event_id")
        now, before = rows.event_type.iloc[-1], state.get[0] if state.exists else None
        state.update((now,))
        state.setTimeoutTimestamp(max(int(rows.ts.max().timestamp() * 1000), state.getCurrentWatermarkMs()) + silent_ms)
        yield pd.DataFrame([(key[0], "add" if before is None else "remain" if before == now else "update", now)], columns=["user_id", "change", "state"])

    kept = events.withWatermark("ts", "1 hour").select("user_id", "event_id", "event_type", "ts")
    return kept.groupBy("user_id").applyInPandasWithState(step, out, "state string", "append", GroupStateTimeout.EventTimeTimeout)


def diff_of_batches(events: DataFrame, act: Callable[[DataFrame, int], None]):
    """A query that hands the exact diff of each micro-batch's users against the batch before to ``act``.

    Versions are kept by batch number in the shared folder, so a batch that is run again, also after a restart, meets the same one before it.
    """
    spark, base = events.sparkSession, f"{shared_dir(events.sparkSession)}/diff-{uuid.uuid4().hex}"

    def run(batch: DataFrame, number: int) -> None:
        batch.select(F.lit("users").alias("onto"), F.concat(F.lit("user/"), "user_id").alias("e")).distinct().write.mode("overwrite").parquet(f"{base}/version-{number}")
        version = lambda n: spark.read.schema("onto string, e string").parquet(f"{base}/version-{n}")
        if number:
            act(exact_diff(version(number - 1), version(number)), number)

    return events.writeStream.option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(run).start()
