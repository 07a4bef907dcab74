"""Streams of location reports: windows, sessions, deduplication, reporting on deviation, periodic release.

Sources are file streams; results are appended to Parquet in the shared folder, and a restart goes on from the checkpoint. What a
batch writes by hand stands in a folder of its own number (or of its window), which a batch that runs again overwrites: so
nothing is published or appended twice.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import classes, resample
from ..plans import pipeline
from ..sources import views

DELAY = "1 hour"
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


shared = pipeline.shared_folder


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", files_per_batch: int | None = None) -> DataFrame:
    """A file stream of events. Watermarks need a zoned timestamp, so ts is cast on the way in."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now and returns what it has written."""
    spark = stream.sparkSession
    out = f"{shared(spark)}/{name}-{uuid.uuid4().hex}"
    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/data")
    q = stream.writeStream.format("parquet").option("path", f"{out}/data").option("checkpointLocation", f"{out}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/data")


def drain_batches(stream: DataFrame, base: str, handle: Callable[[DataFrame, int], None]) -> None:
    """Runs a stream by batches; its progress is kept under base, so the same base goes on where it was."""
    stream.writeStream.foreachBatch(handle).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()


def exists(spark: SparkSession, path: str) -> bool:
    """Whether a folder that Spark writes is complete, by Spark's own file system."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at)


def tumbling(stream: DataFrame, width: str = "24 hours", slide: str | None = None) -> DataFrame:
    """(user_id, start, n, total) of each closed window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    g = stream.withWatermark("ts", DELAY).groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return g.select("user_id", F.col("w.start").alias("start"), "n", "total")


def sessions(stream: DataFrame, gap: str = "12 hours") -> DataFrame:
    """(user_id, start, n): trips that ended, as session windows."""
    g = stream.withWatermark("ts", DELAY).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").alias("start"), "n")


def distinct_reports(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["event_id"])


def predict(model: str, state: tuple, h: float) -> tuple[float, float]:
    """Where both sides expect the object at h. state: last report (h, x, y) and velocity (vx, vy)."""
    h0, x, y, vx, vy = state
    return (x, y) if model == "last" else (x + vx * (h - h0), y + vy * (h - h0))


def updated(model: str, state: tuple | None, h: float, x: float, y: float, gain: float = 0.5) -> tuple:
    """State after a report: 'linear' takes the velocity between the last two reports, 'kalman' corrects it by a constant gain."""
    if state is None or h <= state[0] or model == "last":
        return h, x, y, 0.0, 0.0
    h0, x0, y0, vx, vy = state
    dt = h - h0
    if model == "linear":
        return h, x, y, (x - x0) / dt, (y - y0) / dt
    return h, x, y, vx + gain * ((x - x0) / dt - vx), vy + gain * ((y - y0) / dt - vy)


def walk_reports(rows, state: tuple | None, delta: float, model: str) -> tuple[list, tuple | None]:
    """Reports that an object sends: those whose position is over delta from the expected one."""
    sent = []
    for h, x, y in rows:
        if state is None or np.hypot(*np.subtract(predict(model, state, h), (x, y))) > delta:
            state = updated(model, state, h, x, y)
            sent.append((h, x, y))
    return sent, state


REPORTS = "user_id long, h double, x double, y double"


def report_on_deviation(reports: DataFrame, delta: float, model: str = "linear") -> DataFrame:
    """Retained reports of a stream (user_id, ts, x, y): a stateful operator for each object; five numbers of state."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        frame = pd.concat(list(frames)).sort_values("h")
        sent, last = walk_reports(frame[["h", "x", "y"]].itertuples(index=False), state.get if state.exists else None, delta, model)
        state.update(tuple(map(float, last)))
        yield pd.DataFrame([(key[0], *map(float, r)) for r in sent], columns=["user_id", "h", "x", "y"])

    return reports.groupBy("user_id").applyInPandasWithState(step, REPORTS, "h double, x double, y double, vx double, vy double", "append", GroupStateTimeout.NoTimeout)


def report_on_deviation_batch(reports: DataFrame, delta: float, model: str = "linear") -> DataFrame:
    """The same over a table: the twin that the stream is tested against."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        sent, _ = walk_reports(frame.sort_values("h")[["h", "x", "y"]].itertuples(index=False), None, delta, model)
        return pd.DataFrame([(key[0], *map(float, r)) for r in sent], columns=["user_id", "h", "x", "y"])

    return reports.groupBy("user_id").applyInPandas(run, REPORTS)


def replay_errors(reports: DataFrame, retained: DataFrame, delta: float, model: str) -> DataFrame:
    """(user_id, n, worst): distance between every position and what the retained reports let one expect at its time."""
    both = reports.withColumn("kept", F.lit(False)).unionByName(retained.withColumn("kept", F.lit(True)))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        kept = {r.h: (r.x, r.y) for r in frame[frame.kept].itertuples()}
        state, worst, n = None, 0.0, 0
        for r in frame[~frame.kept].sort_values("h").itertuples():
            if r.h in kept:
                state = updated(model, state, r.h, *kept[r.h])
            worst, n = max(worst, float(np.hypot(*np.subtract(predict(model, state, r.h), (r.x, r.y)))) if state else np.inf), n + 1
        return pd.DataFrame({"user_id": [key[0]], "n": [n], "worst": [worst]})

    return both.groupBy("user_id").applyInPandas(run, "user_id long, n long, worst double")


def as_reports(events: DataFrame) -> DataFrame:
    """Events as location reports (user_id, h, x, y)."""
    return events.select("user_id", views.hour_of(F.col("ts")).alias("h"), F.col("value").alias("x"), views.prop_k(F.col("props")).alias("y"))


RELEASE = "window_lo long, traj_id long, t long, x double, y double"


def periodic_release(stream: DataFrame, k: int, delta: float, pi: int, base: str | None = None) -> DataFrame:
    """(window_lo, traj_id, t, x, y): each closed window of pi ticks, released as one class once all its reports are in.

    A window is released when a later window has reports; objects that span it whole take part. Reports are kept by the window
    that they fall into, and the neighbours that a window needs for its edges are read with it, so a batch reads the windows that it
    closes and no more history. Under one base a restarted or repeated batch goes on: reports stand under the batch's number, releases under
    the window's, and a window whose release is complete stays as it is. Linkage of one object's releases across windows isn't protected:
    each window is a release of its own.
    """
    spark = stream.sparkSession
    base = base or f"{shared(spark)}/periodic-{uuid.uuid4().hex}"
    spark.createDataFrame([], RELEASE).write.mode("ignore").parquet(f"{base}/release/window=none")
    held = "traj_id long, h double, x double, y double, window long, number long"

    def handle(batch: DataFrame, number: int) -> None:
        rows = as_reports(batch).select(F.col("user_id").alias("traj_id"), "h", "x", "y", F.floor(F.col("h") / pi).alias("window"))
        rows.write.mode("overwrite").partitionBy("window").parquet(f"{base}/reports/number={number}")
        reports = spark.read.schema(held).option("basePath", f"{base}/reports").parquet(f"{base}/reports")
        seen = reports.where(F.col("number") <= number).agg(F.min("window").alias("lo"), F.max("window").alias("hi")).first()
        for w in range(seen["lo"] or 0, seen["hi"] or 0):
            path = f"{base}/release/window={w * pi}"
            if exists(spark, path):
                continue
            # An object's position at the window's ends may come from its last report before and its first one after.
            near = reports.where((F.col("number") <= number) & F.col("window").between(w - EDGES, w + EDGES))
            points = resample.resample(near.select("traj_id", "h", "x", "y"))
            inside = points.where(F.col("t").between(w * pi, (w + 1) * pi))
            whole = classes.trim_to_period(inside, pi).where((F.col("class_lo") == w * pi) & (F.col("class_hi") == (w + 1) * pi))
            release = pipeline.tube_anonymize(pipeline.store(whole.select("traj_id", "t", "x", "y"), "window"), k, delta, pi)
            release.published.select(F.lit(w * pi).cast("long").alias("window_lo"), "traj_id", "t", "x", "y").write.mode("overwrite").parquet(path)

    drain_batches(stream, base, handle)
    return spark.read.schema(RELEASE).parquet(f"{base}/release/*")


#: Windows on either side whose reports may give a window's edges.
EDGES = 1


def late_rows(stream: DataFrame, delay_hours: float = 1.0, base: str | None = None) -> DataFrame:
    """(event_id) of rows that came after the stream had passed their time by more than the delay: a side table of what windows drop.

    The time that the stream has reached before a batch is read from what earlier batches wrote, so it survives a restart.
    """
    spark = stream.sparkSession
    base = base or f"{shared(spark)}/late-{uuid.uuid4().hex}"
    spark.createDataFrame([], "event_id long").write.mode("ignore").parquet(f"{base}/late/number=none")
    spark.createDataFrame([], "top double, batch long").write.mode("ignore").parquet(f"{base}/clock/number=none")

    def handle(batch: DataFrame, number: int) -> None:
        rows = batch.withColumn("h", views.hour_of(F.col("ts")))
        before = spark.read.schema("top double, batch long").parquet(f"{base}/clock/*").where(F.col("batch") < number).agg(F.max("top")).first()[0]
        late = rows.where(F.col("h") < before - delay_hours) if before is not None else rows.limit(0)
        late.select("event_id").write.mode("overwrite").parquet(f"{base}/late/number={number}")
        rows.agg(F.max("h").alias("top")).select("top", F.lit(number).cast("long").alias("batch")).write.mode("overwrite").parquet(f"{base}/clock/number={number}")

    drain_batches(stream, base, handle)
    return spark.read.schema("event_id long").parquet(f"{base}/late/*")
