"""Pulling the points of each cluster into a disk of radius delta/2 around its centre, tick by tick."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import dist2d
from .clustering import centres


def pull_into_tube(points: DataFrame, assignment: DataFrame, delta: float = 0.0, delta_col: str | None = None, centre: str = "mean", moved: bool = False) -> DataFrame:
    """(traj_id, t, x, y) of the assigned trajectories; points beyond delta/2 of the centre go to the rim, others stay. With
    moved, how far each point goes is a column as well.

    assignment: traj_id, cluster_id (null: suppressed) and, with delta_col, each object's own delta, of which the cluster's
    smallest holds. Both sides are keyed by trajectory; the mean is one window over (cluster, tick).
    """
    keep = assignment.where("cluster_id IS NOT NULL").select("traj_id", "cluster_id", *([delta_col] if delta_col else []))
    joined = points.join(keep, "traj_id")
    w = Window.partitionBy("cluster_id", "t")
    half = (F.min(delta_col).over(w) if delta_col else F.lit(float(delta))) / 2
    if centre == "mean":
        joined = joined.withColumns({"cx": F.avg("x").over(w), "cy": F.avg("y").over(w), "half": half})
    else:
        joined = joined.withColumn("half", half).join(centres(joined, "cluster_id", centre), ["cluster_id", "t"])
    d = dist2d(F.col("x"), F.col("y"), F.col("cx"), F.col("cy"))
    away = joined.withColumn("d", d)
    to = lambda v, c: F.when(F.col("d") <= F.col("half"), F.col(v)).otherwise(F.col(c) + (F.col(v) - F.col(c)) * F.col("half") / F.col("d"))
    by = [F.greatest(F.col("d") - F.col("half"), F.lit(0.0)).alias("moved")] if moved else []
    return away.select("traj_id", "t", to("x", "cx").alias("x"), to("y", "cy").alias("y"), *by)


def pull_vectors(xs: np.ndarray, ys: np.ndarray, cx: np.ndarray, cy: np.ndarray, half: float) -> tuple[np.ndarray, np.ndarray]:
    """pull_into_tube of arrays: points farther than half from their centre go to the rim."""
    d = np.sqrt((xs - cx) * (xs - cx) + (ys - cy) * (ys - cy))
    stays, by = d <= half, np.where(d > 0, d, 1.0)
    return np.where(stays, xs, cx + (xs - cx) * half / by), np.where(stays, ys, cy + (ys - cy) * half / by)
