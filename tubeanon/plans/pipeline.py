"""The whole method: trim to a period, cluster each class under a cap, pull every cluster into a tube."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import classes, clustering, translate, vectors


@dataclass
class Release:
    """published holds no cluster ids; assignment stays private. trimmed is what was clustered."""

    published: DataFrame
    assignment: DataFrame
    trimmed: DataFrame
    sizes: DataFrame
    radius: float


def store(df: DataFrame, name: str) -> DataFrame:
    """Cuts lineage with a table in the shared folder."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Only a local session may leave it unset, as in tests: it gets a temporary folder."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return found or _own_folder()


def _own_folder(found: list[str] = []) -> str:  # noqa: B006  one folder for the process
    if not found:
        import atexit
        import shutil
        import tempfile

        path = tempfile.mkdtemp(prefix="tube-tables-")
        atexit.register(shutil.rmtree, path, True)
        found.append(f"file://{path}")
    return found[0]


@dataclass
class Ready:
    """What is the same for every k and delta: trimmed points, all objects (stored), those with a vector, numbers of objects and points, half the diagonal
    of the box around all points. With assign also the classes' sizes and the stored assignment of every k."""

    trimmed: DataFrame
    objects: DataFrame
    vectors: DataFrame
    total: int
    n: int
    diag: float
    sizes: DataFrame | None = None
    found: DataFrame | None = None


def prepare(points: DataFrame, pi: int, boundary: str = "grid", own: str | None = None, keep: Callable[[DataFrame], DataFrame] | None = None) -> Ready:
    """points: (traj_id, t, x, y[, own]); own, a number of each object, comes to the vectors as well. keep stores the objects."""
    objects = vectors.to_objects(classes.with_bounds(points, pi, boundary), own)
    objects = store(objects, "vectors") if keep is None else keep(objects)
    side = lambda c: F.pow(F.max(f"max_{c}") - F.min(f"min_{c}"), 2)
    # Driver round trip: a row of dataset figures. Class sizes stay distributed.
    box = objects.agg(F.count("*").alias("total"), F.sum("n").alias("n"), (F.sqrt(side("x") + side("y")) / 2).alias("d")).first()
    vecs = objects.where(F.size("xs") > 0).select("class_lo", "class_hi", "traj_id", "xs", "ys", *([own] if own else []))
    trimmed = vectors.to_points(objects.where(F.size("xs") > 0))  # so that no release trims again
    return Ready(trimmed, objects, vecs, box["total"], box["n"] or 0, box["d"] or 0.0)


def assign(
    ready: Ready, ks: Iterable[int], max_trash: float | None = None, relax: float = 1.5, radius_frac: float = 0.005,
    most: int = clustering.LOCAL_COORDINATES, deltas: Iterable[float] = (), own: str | None = None,
) -> Ready:
    """ready with the quotas of its classes and the assignment for every k; moves that a pull costs are columns of it."""
    sizes = ready.vectors.groupBy("class_lo", "class_hi").agg(F.count("*").alias("pop"))
    sizes = classes.trash_quota(sizes, max(ready.total, 1), max_trash)
    found = clustering.cluster_classes_by(ready.vectors, sizes, ks, ready.diag * radius_frac, relax, most, deltas=deltas, own=own)
    return replace(ready, sizes=sizes, found=store(found, "assignment"))


def tube_anonymize(
    points: DataFrame, k: int, delta: float, pi: int, max_trash: float | None = None, relax: float = 1.5, radius_frac: float = 0.005,
    delta_col: str | None = None, centre: str = "mean", cap_2k: bool = False, boundary: str = "grid", most: int = clustering.LOCAL_COORDINATES,
    ready: Ready | None = None,
) -> Release:
    """points: gridded rows (traj_id, t, x, y[, delta]). The (k, delta) guarantee rests on set sizes and the pull alone, so it holds
    for large classes that are clustered cell by cell, too. ready: what assign made of the same points and settings for this k, if
    there are releases for several."""
    if k < 2 or delta < 0 or pi < 1:
        raise ValueError("k >= 2, delta >= 0 and pi >= 1 are needed")
    ready = ready or assign(prepare(points, pi, boundary), (k,), max_trash, relax, radius_frac, most)
    classed, vecs, r0 = ready.trimmed, ready.vectors, ready.diag * radius_frac
    sizes = ready.sizes.withColumn("eligible", F.col("pop") >= k)
    assignment = ready.found.where(F.col("k") == k).drop("k", "moved", "most")
    if cap_2k:
        parts = clustering.split_large(vecs, assignment, k).select("traj_id", F.col("cluster_id").alias("part"))
        assignment = store(assignment.join(parts, "traj_id", "left").withColumn("cluster_id", F.coalesce("part", "cluster_id")).drop("part"), "assignment")
    used = assignment
    if delta_col:
        used = assignment.join(points.groupBy("traj_id").agg(F.min(delta_col).alias(delta_col)), "traj_id")
    published = translate.pull_into_tube(classed.select("traj_id", "t", "x", "y"), used, delta, delta_col, centre)
    return Release(published, assignment, classed, sizes, r0)


def two_stage(classed: DataFrame, k: int, delta: float, clusterer: Callable[[DataFrame, int], DataFrame]) -> Release:
    """The generic method on classes of equal span: any clusterer of vectors, then the pull."""
    vecs = vectors.to_vectors(classed)
    assignment = store(clusterer(vecs, k), "assignment")
    published = translate.pull_into_tube(classed.select("traj_id", "t", "x", "y"), assignment, delta)
    sizes = classes.class_sizes(classed, k)
    return Release(published, assignment, classed, sizes, 0.0)


def session(app: str = "tubeanon", cores: int = 8) -> SparkSession:
    """A local session for benches and examples; on a cluster the caller brings one."""
    return SparkSession.builder.master(f"local[{cores}]").appName(app).config("spark.sql.shuffle.partitions", str(cores)).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "12g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
