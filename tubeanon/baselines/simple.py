"""Pseudonyms and the linkage attack on them, relational checks, hierarchy and prefix generalisation, grid generalisation."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pseudonymize(points: DataFrame, salt: str) -> DataFrame:
    """(pid, t, x, y): ids replaced by a salted hash, points untouched."""
    return points.select(F.sha2(F.concat(F.lit(salt), F.col("traj_id").cast("string")), 256).alias("pid"), "t", "x", "y")


def linkage_rate(points: DataFrame, cell: float) -> DataFrame:
    """(uniques, total, rate): objects whose pair of first and last cell no other object shares, so that a directory of such places
    would name them."""
    at = F.struct("t", "x", "y")
    ends = points.groupBy("traj_id").agg(F.min(at).alias("a"), F.max(at).alias("b"))
    c = lambda v: F.floor(F.col(v) / cell)
    cells = ends.select("traj_id", c("a.x").alias("ax"), c("a.y").alias("ay"), c("b.x").alias("bx"), c("b.y").alias("by"))
    n = cells.groupBy("ax", "ay", "bx", "by").agg(F.count("*").alias("n"))
    return n.agg(F.sum((F.col("n") == 1).cast("long")).alias("uniques"), F.sum("n").alias("total")).withColumn("rate", F.col("uniques") / F.col("total"))


def linkage_to_directory(points: DataFrame, places: DataFrame, cell: float) -> DataFrame:
    """(linked, correct, total): the attack on pseudonymous traces with a directory of places (place_id, x, y), such as homes. A trace is
    linked if the cell of its mean position holds one place of the directory alone, and correctly so if that is its own (place_id
    is the trace's true id, which only the one who counts knows)."""
    c = lambda v: F.floor(F.col(v) / cell)
    homes = points.groupBy("traj_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y")).select("traj_id", c("x").alias("gx"), c("y").alias("gy"))
    known = places.groupBy(c("x").alias("gx"), c("y").alias("gy")).agg(F.count("*").alias("n"), F.min("place_id").alias("place_id")).where("n = 1")
    found = homes.join(known, ["gx", "gy"], "left")
    return found.agg(F.count("place_id").alias("linked"), F.count_if(F.col("place_id") == F.col("traj_id")).alias("correct"), F.count("*").alias("total"))


def is_k_anonymous(rows: DataFrame, qi: list[str], k: int) -> DataFrame:
    """(qi..., n, ok) for every combination of quasi-identifiers."""
    return rows.groupBy(*qi).agg(F.count("*").alias("n")).withColumn("ok", F.col("n") >= k)


def diversity(assignment: DataFrame, events: DataFrame, sensitive: str = "event_type") -> DataFrame:
    """(cluster_id, values): distinct sensitive values in each set."""
    return events.join(assignment.select("traj_id", "cluster_id"), "traj_id").groupBy("cluster_id").agg(F.count_distinct(sensitive).alias("values"))


def generalize_prefix(column: str, keep: int):
    """The first `keep` characters, the rest masked."""
    return F.rpad(F.substring(column, 1, keep), F.greatest(F.length(column), F.lit(keep)), "*")


def generalize_hierarchy(rows: DataFrame, levels: list[list[str]], k: int) -> tuple[int, DataFrame]:
    """The first of the given lists of columns, from fine to coarse, under which no group is smaller than k: (level, groups).

    One aggregate for each level tried; only a number comes back.
    """
    for i, columns in enumerate(levels):
        groups = is_k_anonymous(rows, columns, k)
        if groups.where("NOT ok").isEmpty() or i == len(levels) - 1:
            return i, groups
    raise ValueError("no levels")


def grid_groups(points: DataFrame, g: float) -> DataFrame:
    """(traj_id, n): objects of the same span that visit the same sequence of grid cells, by a hash of the sequence."""
    cell = F.struct("t", F.floor(F.col("x") / g).alias("gx"), F.floor(F.col("y") / g).alias("gy"))
    trace = points.groupBy("traj_id").agg(F.sha2(F.to_json(F.array_sort(F.collect_list(cell))), 256).alias("trace"))
    return trace.withColumn("n", F.count("*").over(Window.partitionBy("trace"))).select("traj_id", "n")


def grid_safe(points: DataFrame, g: float, k: int) -> DataFrame:
    """(g, groups, safe): cell sequences, and objects that share theirs with k-1 others at least."""
    n = grid_groups(points, g)
    return n.agg(
        F.sum(1 / F.col("n")).alias("groups"), F.sum((F.col("n") >= k).cast("long")).alias("safe"),
    ).select(F.lit(float(g)).alias("g"), F.round("groups").cast("long").alias("groups"), "safe")


def generalize_grid(points: DataFrame, k: int, g0: float, most: int = 40) -> tuple[float, DataFrame]:
    """Doubles the cell until every object is safe: (g, points as cell corners). A pass is one aggregate."""
    g = float(g0)
    for _ in range(most):
        if grid_groups(points, g).where(F.col("n") < k).isEmpty():
            break
        g *= 2
    return g, points.select("traj_id", "t", (F.floor(F.col("x") / g) * g).alias("x_lo"), (F.floor(F.col("y") / g) * g).alias("y_lo"))


def generalize_grid_by_class(classed: DataFrame, k: int, g0: float, most: int = 40) -> tuple[DataFrame, DataFrame]:
    """Doubles the cell of each class on its own until every object of the class is safe: ((class_lo, class_hi, g), points as cell
    corners). Classes below k can't be safe and are left out. A round is one aggregate over the classes that are not done."""
    from ..plans.pipeline import store

    own = ["class_lo", "class_hi"]
    pops = classed.groupBy(*own, "traj_id").agg(F.lit(1).alias("one")).groupBy(*own).agg(F.count("*").alias("pop"))
    levels = store(pops.where(F.col("pop") >= k).select(*own, F.lit(float(g0)).alias("g"), F.lit(False).alias("safe")), "levels")
    for _ in range(most):
        cell = F.struct("t", F.floor(F.col("x") / F.col("g")).alias("gx"), F.floor(F.col("y") / F.col("g")).alias("gy"))
        traces = classed.join(levels.where("NOT safe"), own).groupBy(*own, "traj_id").agg(F.sha2(F.to_json(F.array_sort(F.collect_list(cell))), 256).alias("trace"))
        least = traces.groupBy(*own, "trace").agg(F.count("*").alias("n")).groupBy(*own).agg(F.min("n").alias("n"))
        now = levels.join(least, own, "left").withColumn("safe", F.col("safe") | (F.col("n") >= k))
        levels = store(now.select(*own, F.when(F.col("safe"), F.col("g")).otherwise(F.col("g") * 2).alias("g"), "safe"), "levels")
        if levels.where("NOT safe").isEmpty():
            break
    corner = lambda v: (F.floor(F.col(v) / F.col("g")) * F.col("g")).alias(f"{v}_lo")
    return levels.select(*own, "g"), classed.join(levels, own).select("traj_id", "t", corner("x"), corner("y"), "g")
