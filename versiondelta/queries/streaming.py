"""Streaming queries over the events, each drained to a batch table and held against its batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import stream
from ..storage import written
from .base import query

#: Rows after the last closed window stay in state; an append query puts out windows that the watermark has passed.
LAST = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


def _events(spark, sf):
    return stream.read_events(spark, stream.split_events(spark, sf))


@query("st_tumbling", f"WITH w AS (SELECT date_trunc('day', ts) AS v, count(*) AS n FROM events GROUP BY 1) SELECT v::DATE AS v, n FROM w WHERE v + INTERVAL 1 DAY <= {LAST}")
def st_tumbling(spark, sf):
    return stream.drained(stream.tumbling(_events(spark, sf))).select(F.col("v").cast("date").alias("v"), "n")


@query("st_sliding", f"WITH w AS (SELECT date_trunc('day', ts) - k * INTERVAL 1 DAY AS v, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1) SELECT v::DATE AS v, n FROM w WHERE v + INTERVAL 2 DAY <= {LAST}")
def st_sliding(spark, sf):
    return stream.drained(stream.sliding(_events(spark, sf))).select(F.col("v").cast("date").alias("v"), "n")


@query("st_session", f"WITH g AS (SELECT user_id, ts, sum(CASE WHEN p IS NULL OR ts >= p + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events)), s AS (SELECT user_id, g, max(ts) + INTERVAL 6 HOUR AS e, count(*) AS n FROM g GROUP BY user_id, g) SELECT user_id, count(*) AS sessions, sum(n)::BIGINT AS n FROM s WHERE e <= {LAST} GROUP BY user_id")
def st_session(spark, sf):
    return stream.drained(stream.sessions(_events(spark, sf))).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


@query("st_watermark_late")
def st_watermark_late(spark, sf):
    """The last file repeats early events: they come too late, their windows are closed and stay as they were."""
    folder = stream.split_events(spark, sf, 3)
    early = spark.read.parquet(f"{sf}/events.parquet").filter("event_id < 50")
    early.coalesce(1).write.mode("append").parquet(folder)
    return stream.drained(stream.tumbling(stream.read_events(spark, folder)))


@query("st_dedup", "SELECT count(*) AS n FROM events")
def st_dedup(spark, sf):
    twice = spark.read.parquet(f"{sf}/events.parquet")
    folder = stream.split_events(spark, sf, 1)
    twice.coalesce(1).write.mode("append").parquet(folder)
    return stream.drained(stream.deduplicated(stream.read_events(spark, folder, 2)).select("event_id")).agg(F.count("*").alias("n"))


@query("st_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def st_static_join(spark, sf):
    customers = spark.read.parquet(f"{sf}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return stream.drained(stream.with_static(_events(spark, sf), customers, "user_id").select("c_mktsegment")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("st_stream_join", "SELECT a.user_id, a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def st_stream_join(spark, sf):
    return stream.drained(stream.followed(_events(spark, sf), "click", "purchase"))


@query("st_state_last")
def st_state_last(spark, sf):
    return stream.drained(stream.last_state(_events(spark, sf))).groupBy("change").agg(F.count("*").alias("n"))


@query("st_foreach_diff")
def st_foreach_diff(spark, sf):
    """Exact diffs of consecutive batches, as versions that close one after the other."""
    found = []

    def act(diff, number):
        found.append(written(diff.groupBy("change").agg(F.count("*").alias("n")).withColumn("v", F.lit(number)), "batch-diff"))

    stream.diff_of_batches(_events(spark, sf), act).awaitTermination()
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out
