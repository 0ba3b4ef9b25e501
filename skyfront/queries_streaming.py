"""Registered streaming queries: each runs over all that is there, and its result is read back."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.space import GridZones
from .queries_skyline import frontier_sql
from .runtime import cut, forget, use_shared_folder
from .streaming import frontiers as S

Query = Callable[[SparkSession, str], DataFrame]
Q: dict[str, Query] = {}
O: dict[str, str] = {}


def add(name: str, build: Callable[[SparkSession, str], DataFrame], oracle: str | None = None, mode: str = "append", finish: Callable[[DataFrame], DataFrame] | None = None) -> None:
    def query(s: SparkSession, d: str) -> DataFrame:
        out = S.drain(build(s, d), f"{name}_{uuid.uuid4().hex[:8]}", mode)
        return finish(out) if finish else out

    Q[name] = query
    if oracle:
        O[name] = oracle


def events(s: SparkSession, d: str) -> DataFrame:
    e = S.read_stream(s, f"{d}/events.parquet")
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


def _count(df: DataFrame, frame) -> DataFrame:
    return df.groupBy(frame.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


# complete mode: every window, open ones too, so that the batch query over the same rows is the oracle
add("st_tumbling", lambda s, d: _count(events(s, d), F.window("ts", "6 hours")), "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') + INTERVAL 6 HOUR AS end, count(*) AS n FROM events GROUP BY ALL", "complete")
add("st_sliding", lambda s, d: _count(events(s, d), F.window("ts", "6 hours", "3 hours")), "SELECT start, start + INTERVAL 6 HOUR AS end, count(*) AS n FROM (SELECT time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 3 HOUR AS start FROM events, range(0, 2) r(k)) GROUP BY ALL", "complete")
SESSION = "SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS end, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g"
add("st_session", lambda s, d: events(s, d).groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n"), SESSION, "complete")
# append mode: the windows that the watermark has passed when all is read
DAYS_SQL = "SELECT * FROM (SELECT CAST(CAST(ts AS DATE) AS TIMESTAMP) AS start, CAST(CAST(ts AS DATE) AS TIMESTAMP) + INTERVAL 1 DAY AS end, count(*) AS n FROM events GROUP BY 1, 2) w WHERE w.end <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE"
add("st_late", lambda s, d: _count(events(s, d).withWatermark("ts", "10 minutes"), F.window("ts", "1 day")), DAYS_SQL)
add("st_dedup", lambda s, d: events(s, d).withWatermark("ts", "1 day").select("ts", "user_id", "event_type").dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type"), "SELECT DISTINCT user_id, event_type FROM events")
add("st_dedup_in_watermark", lambda s, d: events(s, d).withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "SELECT DISTINCT event_id FROM events")
#: (query_id, least and greatest value): standing queries on value.
STANDING = [(0, 0.0, 10.0), (1, 5.0, 50.0), (2, 90.0, 1e9)]
add("st_stream_static", lambda s, d: S.stream_boxes(events(s, d).select("event_id", "value"), s.createDataFrame([(q, [a], [b]) for q, a, b in STANDING], "query_id int, lo array<double>, hi array<double>"), ["value"]).select("event_id", "query_id"), f"SELECT event_id, CAST(q AS INTEGER) AS query_id FROM events JOIN (VALUES {', '.join(map(str, STANDING))}) v(q, a, b) ON value BETWEEN a AND b")


def _stream_stream(s: SparkSession, d: str) -> DataFrame:
    a = events(s, d).where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "1 day")
    b = events(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("bt")).withWatermark("bt", "1 day")
    return a.join(b, F.expr("u = v AND bt >= at AND bt <= at + INTERVAL 6 HOURS")).select("a", "b")


add("st_stream_stream", _stream_stream, "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")


def _by_day(s: SparkSession, d: str) -> DataFrame:
    """A source of batches would end windows as they pass; a batch frame gives all windows, the form that is compared."""
    df = s.read.parquet(f"{d}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.window_frontier(df, "value min, user_id min", "ts", "1 day").select("start", "event_id", "user_id", "value")


Q["st_frontier_window_batch"] = _by_day
O["st_frontier_window_batch"] = frontier_sql("SELECT *, CAST(ts AS DATE) AS day FROM events", "value min, user_id min", "CAST(day AS TIMESTAMP) AS start, event_id, user_id, value", by="day")
CLOSED = "start + INTERVAL {1} <= (SELECT max(ts) FROM events) - INTERVAL 1 MINUTE"
DAY_ROWS = "SELECT *, CAST(CAST(ts AS DATE) AS TIMESTAMP) AS start FROM events"
add("st_frontier_window", lambda s, d: S.window_frontier(events(s, d), "value min, user_id min", "ts", "1 day", watermark="1 minute").select("start", "event_id", "user_id", "value"), frontier_sql(f"SELECT * FROM ({DAY_ROWS}) WHERE {CLOSED.format('', '1 DAY')}", "value min, user_id min", "start, event_id, user_id, value", by="start"))
SLIDING_ROWS = "SELECT e.*, time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 12 HOUR AS start FROM events e, range(0, 2) r(k)"
add("st_frontier_sliding", lambda s, d: S.window_frontier(events(s, d), "value min, user_id min", "ts", "1 day", "12 hours", watermark="1 minute").select("start", "event_id", "user_id", "value"), frontier_sql(f"SELECT * FROM ({SLIDING_ROWS}) WHERE {CLOSED.format('', '1 DAY')}", "value min, user_id min", "start, event_id, user_id, value", by="start"))
SESSION_ROWS = "SELECT *, min(ts) OVER (PARTITION BY g) AS start FROM (SELECT *, sum(fresh) OVER (ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (ORDER BY ts, event_id) < INTERVAL 5 MINUTE THEN 0 ELSE 1 END AS fresh FROM events))"


def _sessions(s: SparkSession, d: str) -> DataFrame:
    df = s.read.parquet(f"{d}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.window_frontier(df, "value min, user_id min", "ts", "", gap="5 minutes").select("start", "event_id", "user_id", "value")


Q["st_frontier_session_batch"] = _sessions
O["st_frontier_session_batch"] = frontier_sql(SESSION_ROWS, "value min, user_id min", "start, event_id, user_id, value", by="start")


def _zoned(s: SparkSession, d: str) -> DataFrame:
    """The stream appended to a zoned layout by micro-batches, and what is stored by zone."""
    use_shared_folder(s)
    path = f"{s.sparkContext._jsc.sc().getCheckpointDir().get()}/feed-{uuid.uuid4().hex}"
    zones = GridZones([0.0, 0.0], [100.0, 1000.0], 4)
    S.stream_zoned(events(s, d).select("event_id", "user_id", "value"), "value min, user_id min", zones, f"{path}/data", f"{path}/log").awaitTermination()
    out = cut(s.read.parquet(f"{path}/data").groupBy(F.col("__zone").alias("zone_id")).agg(F.count("*").alias("n"), F.sum("event_id").alias("ids")))
    forget(s, path)
    return out


Q["st_zoned_feed"] = _zoned
O["st_zoned_feed"] = "SELECT CAST(least(greatest(floor(value / 25), 0), 3) + 4 * least(floor(user_id / 250), 3) AS BIGINT) AS zone_id, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM events GROUP BY 1"


def _running(s: SparkSession, d: str) -> DataFrame:
    """The changes added up: what was added and never evicted is the frontier of each key."""
    changes = S.drain(S.running_frontier(events(s, d), "value min, user_id min", "event_type", "event_id"), f"running_{uuid.uuid4().hex[:8]}", "update")
    kept = changes.groupBy("key", "id").agg(F.sum(F.when(F.col("change") == "add", 1).otherwise(-1)).alias("n")).where("n > 0")
    return kept.select(F.col("key").alias("event_type"), F.col("id").alias("event_id"))


Q["st_running_frontier"] = _running
O["st_running_frontier"] = frontier_sql("SELECT * FROM events", "value min, user_id min", "event_type, event_id", by="event_type")
