"""What a release costs: translation, information distortion, discernibility, range-count distortion, and reports."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import dist2d


def _beside(original: DataFrame, published: DataFrame) -> DataFrame:
    """Original rows with the published position (null: gone) and the distance moved."""
    p = published.select("traj_id", "t", F.col("x").alias("px"), F.col("y").alias("py"))
    return original.join(p, ["traj_id", "t"], "left").withColumn("moved", dist2d(F.col("x"), F.col("y"), F.col("px"), F.col("py")))


def translation_distortion(original: DataFrame, published: DataFrame) -> DataFrame:
    """(traj_id, td): summed distance moved, of trajectories that are published."""
    return _beside(original, published).where("moved IS NOT NULL").groupBy("traj_id").agg(F.sum("moved").alias("td"))


def total_translation(original: DataFrame, published: DataFrame) -> DataFrame:
    return translation_distortion(original, published).agg(F.sum("td").alias("ttd"))


def max_translation(original: DataFrame, published: DataFrame) -> DataFrame:
    """(omega): the largest move of one point, the price of a point that is gone."""
    return _beside(original, published).agg(F.max("moved").alias("omega"))


def point_distortion(original: DataFrame, published: DataFrame, omega: float | Column) -> DataFrame:
    """original with `pd`: the distance moved, or omega where the point is gone."""
    price = omega if isinstance(omega, Column) else F.lit(float(omega))
    return _beside(original, published).withColumn("pd", F.coalesce("moved", price))


def traj_distortion(original: DataFrame, published: DataFrame, omega: float) -> DataFrame:
    return point_distortion(original, published, omega).groupBy("traj_id").agg(F.sum("pd").alias("id"))


def info_distortion(original: DataFrame, published: DataFrame, omega: float | None = None) -> DataFrame:
    """(omega, id): total distortion in one pass; omega is the run's largest move unless given."""
    rows = _beside(original, published)
    price = F.max("moved") if omega is None else F.lit(float(omega))
    parts = rows.agg(price.alias("omega"), F.sum("moved").alias("moved"), F.sum(F.when(F.col("moved").isNull(), 1).otherwise(0)).alias("gone"))
    return parts.select(F.coalesce("omega", F.lit(0.0)).alias("omega"), (F.coalesce("moved", F.lit(0.0)) + F.col("gone") * F.coalesce("omega", F.lit(0.0))).alias("id"))


def discernibility(assignment: DataFrame, total: int) -> DataFrame:
    """(dm): squared sizes of the sets, plus the size of the trash times that of the dataset. Objects of `total` that are not in
    the assignment (cut away before) count as trash as well."""
    sizes = assignment.groupBy("cluster_id").agg(F.count("*").alias("n"))
    sets = F.coalesce(F.sum(F.when(F.col("cluster_id").isNotNull(), F.col("n") * F.col("n"))), F.lit(0))
    kept = F.coalesce(F.sum(F.when(F.col("cluster_id").isNotNull(), F.col("n"))), F.lit(0))
    return sizes.agg((sets + (F.lit(total) - kept) * F.lit(total)).cast("long").alias("dm"))


def range_distortion(counts: DataFrame, counts_published: DataFrame) -> DataFrame:
    """(avg_err, n_queries) of |a - b| / max(a, b) over queries by qid; 0 where both counts are 0."""
    both = counts.select("qid", F.col("n").alias("a")).join(counts_published.select("qid", F.col("n").alias("b")), "qid")
    most = F.greatest("a", "b")
    err = F.when(most > 0, F.abs(F.col("a") - F.col("b")) / most).otherwise(F.lit(0.0))
    return both.agg(F.avg(err).alias("avg_err"), F.count("*").alias("n_queries"))


def loss_breakdown(original: DataFrame, published: DataFrame, classed: DataFrame) -> DataFrame:
    """(kind, class_lo, n) with subtotals by kind: points kept, moved, cut by the trim, or removed with their trajectory."""
    p = published.select("traj_id", "t", F.col("x").alias("px"), F.col("y").alias("py"))
    alive = published.select("traj_id").distinct().withColumn("alive", F.lit(True))
    c = classed.groupBy("traj_id").agg(F.min("class_lo").alias("class_lo"))
    rows = original.join(p, ["traj_id", "t"], "left").join(alive, "traj_id", "left").join(c, "traj_id", "left")
    same = (F.col("x") == F.col("px")) & (F.col("y") == F.col("py"))
    kind = F.when(F.col("px").isNotNull() & same, "kept").when(F.col("px").isNotNull(), "moved").when(F.col("alive"), "cut").otherwise("removed")
    return rows.withColumn("kind", kind).rollup("kind", "class_lo").agg(F.count("*").alias("n")).where("kind IS NOT NULL")


def trash_report(assignment: DataFrame, total: int) -> DataFrame:
    """(role, n, rate) of every role, with the share of all objects. Objects of `total` that are in no row of the assignment had no
    two multiples of the period: no_period."""
    roles = assignment.groupBy("role").agg(F.count("*").alias("n"))
    lost = assignment.agg((F.lit(int(total)) - F.count("*")).alias("n")).where("n > 0").select(F.lit("no_period").alias("role"), "n")
    return roles.unionByName(lost).withColumn("rate", F.col("n") / F.lit(float(total)))


def cost_report(assignment: DataFrame) -> DataFrame:
    """(class_lo, class_hi, objects, passes, tried, rows) of each class: passes over it (skipped ones too), pivots looked at and rows of
    distances computed. A cut class adds up its cells."""
    cell = assignment.groupBy("class_lo", "class_hi", "cell").agg(F.count("*").alias("n"), *(F.max(c).alias(c) for c in ("pass", "tried", "rows")))
    return cell.groupBy("class_lo", "class_hi").agg(
        F.sum("n").alias("objects"), F.max("pass").cast("long").alias("passes"), F.sum("tried").alias("tried"), F.sum("rows").alias("rows"),
    )


def radius_report(assignment: DataFrame) -> DataFrame:
    """(cluster_id, size, radius): the largest distance from the pivot."""
    return assignment.where("cluster_id IS NOT NULL").groupBy("cluster_id").agg(F.count("*").alias("size"), F.max("dist").alias("radius"))


def dataset_card(points: DataFrame, classed: DataFrame, pi: int) -> DataFrame:
    """One row: half-diagonal, objects, period, classes, longest span, largest class."""
    w, h = F.max("x") - F.min("x"), F.max("y") - F.min("y")
    a = points.agg((F.sqrt(w * w + h * h) / 2).alias("semi_diag"), F.count_distinct("traj_id").alias("n_traj"))
    one = classed.groupBy("class_lo", "class_hi", "traj_id").agg(F.lit(1).alias("one")).groupBy("class_lo", "class_hi").agg(F.count("*").alias("pop"))
    b = one.agg(F.count("*").alias("n_classes"), F.max(F.col("class_hi") - F.col("class_lo")).alias("max_span"), F.max("pop").alias("max_pop"))
    return a.crossJoin(b).withColumn("pi", F.lit(pi).cast("long"))
