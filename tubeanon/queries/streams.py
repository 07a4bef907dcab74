"""Streaming queries; each has the SQL of its batch twin, with the cut-off that the watermark makes."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..sources import views
from ..streaming import jobs
from .core import te
from .registry import query, r6, s6

LAST = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
START = "strftime({}, '%Y-%m-%d %H:%M')"


def start():
    return F.date_format("start", "yyyy-MM-dd HH:mm").alias("start")


@query(
    "stream_tumbling",
    f"SELECT user_id, {START.format('w')} AS start, count(*) AS n, {s6('sum(value)', 'total')} FROM (SELECT *, date_trunc('day', ts) AS w FROM events) GROUP BY user_id, w HAVING w + INTERVAL 24 HOUR <= {LAST}",
)
def stream_tumbling(s, d):
    return jobs.drain(jobs.tumbling(jobs.event_stream(s, d)), "tumbling").select("user_id", start(), "n", r6("total"))


@query(
    "stream_sliding",
    f"SELECT user_id, {START.format('w')} AS start, count(*) AS n, {s6('sum(value)', 'total')} FROM (SELECT *, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY user_id, w HAVING w + INTERVAL 24 HOUR <= {LAST}",
)
def stream_sliding(s, d):
    return jobs.drain(jobs.tumbling(jobs.event_stream(s, d), "24 hours", "12 hours"), "sliding").select("user_id", start(), "n", r6("total"))


@query(
    "stream_session",
    f"""SELECT user_id, {START.format('min(ts)')} AS start, count(*) AS n FROM (
SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS trip FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 12 HOUR THEN 1 ELSE 0 END AS cut FROM events)) GROUP BY user_id, trip HAVING max(ts) + INTERVAL 12 HOUR <= {LAST}""",
)
def stream_session(s, d):
    return jobs.drain(jobs.sessions(jobs.event_stream(s, d)), "sessions").select("user_id", start(), "n")


query("stream_dedup", "SELECT event_id, user_id FROM events")(
    lambda s, d: jobs.drain(jobs.distinct_reports(jobs.event_stream(s, d)), "dedup").select("event_id", "user_id"),
)


@query("stream_static_join", "SELECT event_id, user_id, 20.0::DOUBLE * (1 + user_id % 3) AS delta FROM events")
def stream_static_join(s, d):
    deltas = views.table(s, d, "events").select("user_id").distinct().withColumn("delta", 20.0 * (1 + F.col("user_id") % 3))
    return jobs.drain(jobs.event_stream(s, d).join(deltas, "user_id").select("event_id", "user_id", "delta"), "static-join")


def split_events(s, d) -> str:
    """Events as three files in order of time, the last with every 50th event of the first part: rows that come late."""
    folder = f"{jobs.shared(s)}/events-{uuid.uuid4().hex}"
    e = views.table(s, d, "events")
    n = e.count()
    late = (F.col("event_id") < n // 3) & (F.col("event_id") % 50 == 0)
    part = F.when(late, 2).otherwise(F.least(F.floor(F.col("event_id") * 3 / n), F.lit(2)))
    for i in range(3):
        e.withColumn("part", part).where(F.col("part") == i).drop("part").coalesce(1).write.parquet(f"{folder}/{i}")
    return folder


@query("stream_late_rows", "SELECT event_id FROM events, (SELECT count(*) AS n FROM events) WHERE event_id < n // 3 AND event_id % 50 = 0")
def stream_late_rows(s, d):
    folder = split_events(s, d)
    reader = s.readStream.schema(jobs.EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{folder}/*").withColumn("ts", F.col("ts").cast("timestamp"))
    return jobs.late_rows(reader)


def deviation(s, d, model):
    stream = jobs.event_stream(s, d)
    retained = jobs.drain(jobs.report_on_deviation(jobs.as_reports(stream), 30.0, model), f"reports-{model}")
    table = jobs.as_reports(views.table(s, d, "events"))
    twin = jobs.report_on_deviation_batch(table, 30.0, model)
    unlike = retained.exceptAll(twin).count() + twin.exceptAll(retained).count()
    errors = jobs.replay_errors(table, retained, 30.0, model)
    return errors.agg(
        F.count("*").alias("objects"), F.sum("n").alias("reports"), F.sum((F.col("worst") > 30.0 * (1 + 1e-9)).cast("long")).alias("beyond_delta"),
    ).withColumn("unlike_twin", F.lit(unlike).cast("long"))


for _model in ("last", "linear", "kalman"):
    _name = "stream_report_on_deviation" + ("" if _model == "linear" else f"_{_model}")
    query(
        _name,
        "SELECT count(DISTINCT user_id) AS objects, count(*) AS reports, CAST(0 AS BIGINT) AS beyond_delta, CAST(0 AS BIGINT) AS unlike_twin FROM events",
    )(lambda s, d, m=_model: deviation(s, d, m))


@query("stream_periodic_release", "SELECT CAST(0 AS BIGINT) AS invented, CAST(0 AS BIGINT) AS lonely, CAST(0 AS BIGINT) AS off_window, true AS some")
def stream_periodic_release(s, d):
    """Windows of 240 hours: every published point is near an original one's tick, and no window publishes fewer than k objects."""
    r = jobs.periodic_release(jobs.event_stream(s, d), 3, 40.0, 240)
    points = te(s, d).select("traj_id", "t")
    alone = r.groupBy("window_lo").agg(F.count_distinct("traj_id").alias("n")).where("n < 3")
    off = r.where("t < window_lo OR t > window_lo + 240")
    return r.agg((F.count("*") > 0).alias("some")).select(
        F.lit(r.join(points, ["traj_id", "t"], "left_anti").count()).cast("long").alias("invented"),
        F.lit(alone.count()).cast("long").alias("lonely"), F.lit(off.count()).cast("long").alias("off_window"), "some",
    )


