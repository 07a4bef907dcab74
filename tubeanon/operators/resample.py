"""Sampling: positions at any time, one common grid, coarser grids, trips. All windows are keyed by the object, so a chain of
these operators needs one exchange."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import lerp


def _segments(raw: DataFrame) -> DataFrame:
    w = Window.partitionBy("traj_id").orderBy("h")
    return raw.withColumns({"h2": F.lead("h").over(w), "x2": F.lead("x").over(w), "y2": F.lead("y").over(w)})


def resample(raw: DataFrame, step: float = 1.0, max_gap: float | None = None) -> DataFrame:
    """(traj_id, t, x, y) at every integer multiple of step inside each object's span, by straight constant-speed motion.

    Segments longer than max_gap yield nothing. A last sample that lies on the grid is kept.
    """
    s = _segments(raw if step == 1.0 else raw.withColumn("h", F.col("h") / step))
    first, last = F.ceil("h").cast("long"), F.ceil("h2").cast("long") - 1
    inside = F.col("h2").isNotNull() & (last >= first)
    if max_gap is not None:
        inside &= F.col("h2") - F.col("h") <= max_gap / step
    at_end = F.col("h2").isNull() & (F.col("h") == F.floor("h"))
    # sequence() would count down when last < first, hence the guard.
    ticks = F.when(inside, F.sequence(first, last)).when(at_end, F.array(first))
    on = s.withColumn("t", F.explode(ticks))
    at = lambda a, b: F.when(F.col("h2").isNull(), F.col(a)).otherwise(lerp(F.col(a), F.col(b), F.col("t"), F.col("h"), F.col("h2")))
    return on.select("traj_id", "t", at("x", "x2").alias("x"), at("y", "y2").alias("y"))


def position_at(raw: DataFrame, probes: DataFrame) -> DataFrame:
    """(traj_id, h, x, y) of each object at the probe times (column `probe`) that its span covers.

    Each probe goes to the segment that holds it, by an equi-join on whole buckets of time that the segment crosses.
    """
    s = _segments(raw).withColumn("bucket", F.explode(F.sequence(F.floor("h"), F.floor(F.coalesce("h2", "h")))))
    hit = s.join(probes.withColumn("bucket", F.floor("probe")), "bucket")
    hit = hit.where((F.col("probe") >= F.col("h")) & ((F.col("probe") < F.col("h2")) | (F.col("h2").isNull() & (F.col("probe") == F.col("h")))))
    at = lambda a, b: F.when(F.col("h2").isNull(), F.col(a)).otherwise(lerp(F.col(a), F.col(b), F.col("probe"), F.col("h"), F.col("h2")))
    return hit.select("traj_id", F.col("probe").alias("h"), at("x", "x2").alias("x"), at("y", "y2").alias("y"))


def coarsen(points: DataFrame, factor: int, mean: bool = False) -> DataFrame:
    """Every factor-th tick, or the mean of each bucket of factor ticks."""
    if not mean:
        return points.where(F.col("t") % factor == 0)
    return points.groupBy("traj_id", (F.floor(F.col("t") / factor) * factor).cast("long").alias("t")).agg(F.avg("x").alias("x"), F.avg("y").alias("y"))


def segment(raw: DataFrame, max_gap: float) -> DataFrame:
    """raw with `trip`, a number that grows by one after every gap longer than max_gap."""
    w = Window.partitionBy("traj_id").orderBy("h")
    cut = F.when(F.col("h") - F.lag("h").over(w) > max_gap, 1).otherwise(0)
    return raw.withColumn("cut", cut).withColumn("trip", F.sum("cut").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("cut")
