"""Trajectories of a class as vectors, their mean, and the starting cap of cluster radii."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .classes import inside


def to_vectors(classed: DataFrame) -> DataFrame:
    """(class_lo, class_hi, traj_id, xs, ys): one row for each trajectory, coordinates in order of time."""
    trace = F.array_sort(F.collect_list(F.struct("t", "x", "y")))
    rows = classed.groupBy("class_lo", "class_hi", "traj_id").agg(trace.alias("trace"))
    return rows.select("class_lo", "class_hi", "traj_id", F.col("trace.x").alias("xs"), F.col("trace.y").alias("ys"))


def to_objects(bounded: DataFrame, own: str | None = None) -> DataFrame:
    """A row for each object of points with bounds, all in one pass: its vector as to_vectors has it, with its ticks (empty: the trim leaves nothing),
    its number of points and the box around all of them, and the least `own`."""
    kept = F.when(inside(), F.struct("t", "x", "y"))
    ends = [f(c).alias(f"{n}_{c}") for c in ("x", "y") for n, f in (("min", F.min), ("max", F.max))]
    more = [F.min(own).alias(own)] if own else []
    rows = bounded.groupBy("traj_id").agg(
        F.first("class_lo").alias("class_lo"), F.first("class_hi").alias("class_hi"), F.array_sort(F.collect_list(kept)).alias("trace"),
        F.count("*").alias("n"), *ends, *more,
    )
    return rows.withColumns({"ts": F.col("trace.t"), "xs": F.col("trace.x"), "ys": F.col("trace.y")}).drop("trace")


def to_points(objects: DataFrame) -> DataFrame:
    """(traj_id, t, x, y, class_lo, class_hi) of the vectors of to_objects: what the trim left."""
    p = objects.select("traj_id", "class_lo", "class_hi", F.explode(F.arrays_zip("ts", "xs", "ys")).alias("p"))
    return p.select("traj_id", F.col("p.ts").alias("t"), F.col("p.xs").alias("x"), F.col("p.ys").alias("y"), "class_lo", "class_hi")


def mean_trajectory(classed: DataFrame) -> DataFrame:
    return classed.groupBy("class_lo", "class_hi", "t").agg(F.avg("x").alias("mx"), F.avg("y").alias("my"))


def box(points: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Half the diagonal of the smallest box around all points (of each group)."""
    w, h = F.max("x") - F.min("x"), F.max("y") - F.min("y")
    return points.groupBy(*(by or [])).agg((F.sqrt(w * w + h * h) / 2).alias("semi_diag"))


def initial_radius(points: DataFrame, frac: float = 0.005, scope: str = "dataset") -> DataFrame:
    """(semi_diag, r0), for the whole dataset or for each class."""
    return box(points, ["class_lo", "class_hi"] if scope == "class" else None).withColumn("r0", F.col("semi_diag") * frac)
