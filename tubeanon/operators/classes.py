"""Classes of equal time span: trimming to a period, class sizes, the share of outliers that each class may lose."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def with_bounds(points: DataFrame, pi: int, boundary: str = "grid") -> DataFrame:
    """points with the bounds class_lo and class_hi of their object, as trim_to_period finds them; nothing is cut."""
    if pi < 1:
        raise ValueError("pi must be at least 1")
    w = Window.partitionBy("traj_id")
    if boundary == "grid":
        lo, hi = F.ceil(F.min("t").over(w) / pi) * pi, F.floor(F.max("t").over(w) / pi) * pi
    elif boundary == "occurring":
        on = F.when(F.col("t") % pi == 0, F.col("t"))
        lo, hi = F.min(on).over(w), F.max(on).over(w)
    else:
        raise ValueError("boundary is 'grid' or 'occurring'")
    return points.withColumns({"class_lo": lo.cast("long"), "class_hi": hi.cast("long")})


def inside() -> Column:
    """Rows of with_bounds that a trim keeps."""
    return (F.col("class_lo") <= F.col("class_hi")) & F.col("t").between(F.col("class_lo"), F.col("class_hi"))


def trim_to_period(points: DataFrame, pi: int, boundary: str = "grid") -> DataFrame:
    """Cuts every trajectory to [first multiple of pi at or after its start, last one at or before its end].

    boundary 'grid' takes any multiple inside the span, 'occurring' only ticks that the trajectory has. Trajectories without
    two such bounds in order vanish. Adds class_lo and class_hi; the window form keeps the partitioning by object.
    """
    return with_bounds(points, pi, boundary).where(inside())


def lost_to_period(points: DataFrame, pi: int, boundary: str = "grid") -> DataFrame:
    """(traj_id) of the objects that trim_to_period leaves nothing of."""
    return points.select("traj_id").distinct().join(trim_to_period(points, pi, boundary).select("traj_id"), "traj_id", "left_anti")


def exact_classes(points: DataFrame) -> DataFrame:
    """(class_lo, class_hi, n): the classes that the data has without trimming."""
    span = points.groupBy("traj_id").agg(F.min("t").alias("class_lo"), F.max("t").alias("class_hi"))
    return span.groupBy("class_lo", "class_hi").agg(F.count("*").alias("n"))


def class_sizes(classed: DataFrame, k: int) -> DataFrame:
    """(class_lo, class_hi, pop, span, eligible) for each class; a trajectory starts exactly once at its class's first tick or later."""
    one = classed.groupBy("class_lo", "class_hi", "traj_id").agg(F.lit(1).alias("one"))
    sizes = one.groupBy("class_lo", "class_hi").agg(F.count("*").alias("pop"))
    return sizes.withColumns({"span": F.col("class_hi") - F.col("class_lo"), "eligible": F.col("pop") >= k})


def trash_quota(sizes: DataFrame, total: int, max_trash: float | None = None) -> DataFrame:
    """sizes with `quota`: the class's share of max_trash (a tenth of all trajectories unless given), rounded down."""
    most = total / 10.0 if max_trash is None else float(max_trash)
    return sizes.withColumn("quota", F.floor(F.col("pop") * most / F.lit(float(total))).cast("long"))
