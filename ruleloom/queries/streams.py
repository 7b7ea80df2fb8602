"""Streams run to their end, held against the batch answer."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from .. import streaming
from ..analyses.clients import LOCAL
from ..sources.program import program_facts
from .sql import rec

QUERIES, SQL = {}, {}


def _stream(spark, sf):
    batch = spark.read.parquet(f"{sf}/events.parquet")
    return spark.readStream.schema(batch.schema).option("pathGlobFilter", "events.parquet*").parquet(sf).withColumn("ts", F.col("ts").cast("timestamp"))


def _name(kind: str) -> str:
    return f"{kind}_{uuid.uuid4().hex[:8]}"


def window_counts(spark, sf):
    out = streaming.run_to_end(streaming.windowed_counts(_stream(spark, sf)), _name("windows"), "complete")
    return out.select(F.unix_seconds(F.col("window.start")).alias("start"), "event_type", "n")


QUERIES["stream_window_counts"] = window_counts
SQL["stream_window_counts"] = "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY ALL"


def pattern(spark, sf):
    return streaming.run_to_end(streaming.pattern_stream(_stream(spark, sf), [{"signup"}, {"error"}, {"purchase"}]), _name("pattern"))


QUERIES["stream_pattern"] = pattern


def dedup(spark, sf):
    return streaming.run_to_end(streaming.first_seen(_stream(spark, sf)), _name("dedup")).select("event_id")


QUERIES["stream_dedup"], SQL["stream_dedup"] = dedup, "SELECT DISTINCT event_id FROM events"


def maintained(spark, sf):
    """The copy closure kept up over three deliveries of copies."""
    own = program_facts(spark, sf).inputs("alloc", "copy_edge")
    state = streaming.Maintained(spark, LOCAL)
    out = state.add({"alloc": own["alloc"], "copy_edge": own["copy_edge"].filter("dst % 3 = 0")})
    for k in (1, 2):
        out = state.add({"copy_edge": own["copy_edge"].filter(f"dst % 3 = {k}")})
    return out["points_to"]


QUERIES["stream_maintained_closure"] = maintained
SQL["stream_maintained_closure"] = rec("SELECT var, obj FROM cl", "cl AS (SELECT var, obj FROM alloc UNION SELECT c.dst, x.obj FROM cl x JOIN copy_edge c ON c.src = x.var)")


def sliding(spark, sf):
    """Events of a day, counted every six hours."""
    out = streaming.run_to_end(streaming.windowed_counts(_stream(spark, sf), "1 day", "6 hours"), _name("sliding"), "complete")
    return out.select(F.unix_seconds(F.col("window.start")).alias("start"), "event_type", "n")


QUERIES["stream_sliding_counts"] = sliding
SQL["stream_sliding_counts"] = "SELECT CAST(floor(epoch(ts) / 21600) AS BIGINT) * 21600 - k * 21600 AS start, event_type, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL"


def session_counts(spark, sf):
    out = streaming.run_to_end(streaming.sessions(_stream(spark, sf)), _name("sessions"), "complete")
    return out.select("user_id", F.unix_micros(F.col("session.start")).alias("start"), "n")


QUERIES["stream_sessions"] = session_counts
SQL["stream_sessions"] = """WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 1 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k"""


def with_stored(spark, sf):
    """Events as they arrive with the nation of the customer of their user's number."""
    stored = spark.read.parquet(f"{sf}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").cast("long").alias("nation"))
    return streaming.run_to_end(streaming.with_stored(_stream(spark, sf), stored, "user_id"), _name("stored")).select("event_id", "nation")


QUERIES["stream_static_join"] = with_stored
SQL["stream_static_join"] = "SELECT event_id, CAST(c_nationkey AS BIGINT) AS nation FROM events JOIN customer ON c_custkey = user_id"


def two_streams(spark, sf):
    """Errors with the purchases of the same user within an hour after them."""
    of = lambda kind: _stream(spark, sf).filter(F.col("event_type") == kind)
    return streaming.run_to_end(streaming.joined(of("error"), of("purchase"), "user_id"), _name("two")).select("id_a", "id_b")


QUERIES["stream_stream_join"] = two_streams
SQL["stream_stream_join"] = """SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR
WHERE a.event_type = 'error' AND b.event_type = 'purchase'"""
