"""Queries that run a stream over the event files and read back what it put out."""

from __future__ import annotations

from pyspark.sql import functions as F

from sketchpress.operators.evaluate import Try
from sketchpress.plans import sql
from sketchpress.plans.core import query
from sketchpress.sources import streams
from sketchpress.sources.shared import shared_path
from sketchpress.sources.tables import event_stream, table
from sketchpress.spec import CompressSpec, SketchSpec
from sketchpress.streaming import periods

DAILY = SketchSpec("cm", 256)
_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
_KEYED = f"SELECT key, date_trunc('day', ts) AS day, ('0x' || substr(md5('d' || chr(31) || key), 1, 8))::BIGINT % 8 AS device FROM ({streams.EVENT_SQL})"


_DEVICE_OF = "(('0x' || substr(md5('d' || chr(31) || key), 1, 8))::BIGINT % 8)"


@query(f"SELECT day::TIMESTAMP AS day, device::INTEGER AS device, pos, count(*)::BIGINT AS val FROM ({sql.cells(_KEYED, DAILY.width, 3, 'day, device')}) WHERE day + INTERVAL 1 DAY <= {_CLOSED} GROUP BY ALL")
def stream_cm_daily(spark, d):
    return periods.finished(periods.daily_counters(event_stream(spark, d), DAILY))


_DAYS = f"SELECT day, device, key, count(*)::BIGINT AS f FROM ({_KEYED}) WHERE day + INTERVAL 1 DAY <= {_CLOSED} GROUP BY ALL"
_SENT = Try("ic", DAILY.width, 8, 2, iters=2)


@query(f"""SELECT (grp // 8)::DATE_PLACEHOLDER AS day, (grp % 8)::INTEGER AS device, comp_error, {14 + 4 * (DAILY.width // 8 + 3) + DAILY.width // 4}::INTEGER AS n_bytes
  FROM ({sql.evaluated(f"SELECT epoch(day)::BIGINT // 86400 * 8 + device AS grp, key, f FROM ({_DAYS})", [_SENT], by="grp")})""".replace("(grp // 8)::DATE_PLACEHOLDER", "DATE '1970-01-01' + (grp // 8)::INTEGER"))
def stream_compressed_daily(spark, d):
    """Each day's sketches, compressed when the day closes and written by day and device; and what was written, read back."""
    out = shared_path(spark, "sent")
    periods.compressed_days(event_stream(spark, d), DAILY, CompressSpec("ic", 8, 2, iters=2), out)
    return spark.read.parquet(out).select("day", "device", "comp_error", F.length("packed").alias("n_bytes"))


@query(f"""WITH keyed AS (SELECT device, day, ts, event_id FROM (SELECT *, {_DEVICE_OF} AS device, date_trunc('day', ts) AS day FROM ({streams.EVENT_SQL}))),
first AS (SELECT max(ts) - INTERVAL 1 HOUR AS upto FROM keyed WHERE event_id % 10 <> 3 AND event_id <> (SELECT max(event_id) FROM keyed WHERE event_id % 10 <> 3)), closed AS (SELECT max(ts) - INTERVAL 1 HOUR AS upto FROM keyed)
SELECT day::TIMESTAMP AS day, device::INTEGER AS device, count(*)::BIGINT AS sent, (count(*) FILTER (NOT late))::BIGINT AS counted, (count(*) FILTER (late))::BIGINT AS late
FROM (SELECT *, event_id % 10 = 3 AND day + INTERVAL 1 DAY <= (SELECT upto FROM first) AS late FROM keyed) WHERE day + INTERVAL 1 DAY <= (SELECT upto FROM closed) GROUP BY day, device""")
def stream_late_rows(spark, d):
    """One event in ten comes after all others, the last of which comes on its own: those of closed days don't count any more."""
    events = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    early = events.where("event_id % 10 <> 3")
    last = early.agg(F.max("event_id")).first()[0]
    return periods.late_rows([early.where(F.col("event_id") != last), early.where(F.col("event_id") == last), events.where("event_id % 10 = 3")])


_CU_DAYS = f"SELECT key, epoch(day)::BIGINT // 86400 * 8 + device AS grp, row_number() OVER (PARTITION BY day, device ORDER BY ts, event_id) AS n FROM (SELECT *, date_trunc('day', ts) AS day, {_DEVICE_OF} AS device FROM ({streams.EVENT_SQL})) WHERE day + INTERVAL 1 DAY <= {_CLOSED}"


@query(f"""SELECT (DATE '1970-01-01' + (device // 8)::INTEGER)::TIMESTAMP AS day, (device % 8)::INTEGER AS device, pos, val FROM ({sql.conservative(_CU_DAYS.replace(" AS grp,", " AS device,"), 256, 3)})""")
def stream_cu_daily(spark, d):
    return periods.finished(periods.daily_conservative(event_stream(spark, d), SketchSpec("cu", 256)))


@query(f"SELECT ws AS start, event_type, count(*)::BIGINT AS n FROM (SELECT event_type, ts, unnest([date_trunc('hour', ts) - to_hours(h::INTEGER) FOR h IN range(24)]) AS ws FROM events) WHERE hour(ws) % 6 = 0 AND ts < ws + INTERVAL 24 HOUR AND ws + INTERVAL 24 HOUR <= {_CLOSED} GROUP BY ALL")
def stream_sliding_counts(spark, d):
    """Days that begin every six hours."""
    events = event_stream(spark, d).withWatermark("ts", periods.LATE)
    return periods.finished(events.groupBy(F.window("ts", "24 hours", "6 hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n"))


@query(
    f"""WITH marked AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
numbered AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM marked)
SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM numbered GROUP BY user_id, s HAVING max(ts) + INTERVAL 6 HOUR <= {_CLOSED}"""
)
def stream_session_counts(spark, d):
    """Runs of a user's events with gaps of less than six hours."""
    events = event_stream(spark, d).withWatermark("ts", periods.LATE)
    sessions = events.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return periods.finished(sessions.select("user_id", F.col("w.start").alias("start"), "n"))


@query("SELECT DISTINCT event_id, event_type FROM events")
def stream_dedup(spark, d):
    """Each event once, though the stream holds all twice."""
    events = event_stream(spark, d)
    twice = events.union(events).withWatermark("ts", periods.LATE)
    return periods.finished(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


@query("SELECT event_type, count(*)::BIGINT AS n, bool_and(r_name = 'ASIA') AS known FROM events, region WHERE r_regionkey = user_id % 5 AND r_name = 'ASIA' GROUP BY event_type")
def stream_static_join(spark, d):
    """A stream joined with a table, counted from what it put out."""
    region = spark.read.parquet(f"{d}/region.parquet").where("r_name = 'ASIA'")
    joined = event_stream(spark, d).join(F.broadcast(region), F.col("r_regionkey") == F.col("user_id") % 5).select("event_type", "r_name")
    return periods.finished(joined).groupBy("event_type").agg(F.count("*").alias("n"), F.every(F.col("r_name") == "ASIA").alias("known"))
