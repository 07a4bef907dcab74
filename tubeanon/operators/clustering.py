"""Clustering of classes on the cluster: a class that fits a task runs the exact kernel; larger ones are cut into cells first."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel

ASSIGNMENT = "class_lo long, class_hi long, traj_id long, cluster_id long, role string, dist double, radius double, pass int, tried long, rows long, cell long"
#: A class of more coordinates than this (rows x ticks x 2) is cut into cells.
LOCAL_COORDINATES = 64_000_000
#: So is one of more work in a pass: rows times coordinates, as a pass may compute every row of distances.
LOCAL_WORK = 200_000_000_000
#: The same for the split of one large cluster, which grows with the square of the rows.
SPLIT_COORDINATES = 262_144
#: Up to so many coordinates all rows of edit distances are kept.
EDIT_COORDINATES = 40_000


def matrix_of(frame: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Ids in order, and a row of x's then y's for each."""
    frame = frame.sort_values("traj_id", kind="stable")
    X = np.concatenate([np.stack(frame["xs"].to_list()), np.stack(frame["ys"].to_list())], axis=1).astype(float) if len(frame) else np.zeros((0, 0))
    return frame["traj_id"].to_numpy(), X


def rows_of(key: tuple, ids: np.ndarray, found: kernel.Assignment, cell: int = 0) -> pd.DataFrame:
    cluster = pd.array([ids[c] if c >= 0 else None for c in found.cluster], dtype="Int64")
    return pd.DataFrame({"class_lo": key[0], "class_hi": key[1], "traj_id": ids, "cluster_id": cluster, "role": found.role, "dist": found.dist, "radius": found.radius, "pass": found.passes, "tried": found.tried, "rows": found.rows, "cell": cell})


def cluster_classes(vectors: DataFrame, sizes: DataFrame, k: int, r0: float, relax: float = 1.5, most: int = LOCAL_COORDINATES, skip: bool = True) -> DataFrame:
    """The capped greedy assignment of every class of `vectors`; `sizes` holds class_lo, class_hi, pop, quota.

    Classes below k become trash with the role small_class, outside the quota.
    """
    return cluster_classes_by(vectors, sizes, (k,), r0, relax, most, skip).drop("k", "moved", "most")


def cluster_classes_by(
    vectors: DataFrame, sizes: DataFrame, ks: Iterable[int], r0: float, relax: float = 1.5, most: int = LOCAL_COORDINATES, skip: bool = True,
    deltas: Iterable[float] = (), own: str | None = None,
) -> DataFrame:
    """The same for several k (column k), a class or cell in one task, whose distances serve all of them: cells hold as many rows as the
    largest k needs. moved and most: what a pull into a tube of each of the deltas, and last of the set's least `own`, a column of the
    vectors, moves an object's points together and at most; they are measured where the sets are made, so that no point is sent on."""
    ks, deltas = tuple(ks), tuple(deltas)
    rows = vectors.join(F.broadcast(sizes.select("class_lo", "class_hi", "pop", "quota")), ["class_lo", "class_hi"])
    # Driver round trip: one number says whether any class has to be cut.
    held = vectors.groupBy("class_lo", "class_hi").agg(F.sum(F.size("xs").cast("long") * 2).alias("n_all"), F.count("*").alias("n_rows"))
    cells = _with_cells(rows, max(ks), most) if (held.agg(F.max(_parts(most))).first()[0] or 0) > 1 else rows.withColumn("cell", F.lit(0).cast("long"))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("traj_id", kind="stable")
        ids, X = matrix_of(frame)
        lo, hi, cell = (int(frame[c].iloc[0]) for c in ("class_lo", "class_hi", "cell"))
        quota = int(frame["quota"].iloc[0]) * len(ids) // max(int(frame["pop"].iloc[0]), 1)
        D, out = kernel.distances(X) if len(ids) >= min(ks) else None, []
        for k in ks:
            if len(ids) < k:
                found = kernel.Assignment(np.full(len(ids), -1), ["small_class"] * len(ids), np.full(len(ids), np.nan), 0.0, 0)
            else:
                D.forget()
                found = kernel.capped_greedy(X, k, quota, r0, relax, skip, D=D)
            halves = np.tile(np.array(deltas) / 2, (len(ids), 1))
            if own is not None:
                least = np.full(len(ids), np.inf)
                np.minimum.at(least, found.cluster[found.cluster >= 0], frame[own].to_numpy()[found.cluster >= 0])
                halves = np.column_stack([halves, least[found.cluster] / 2])
            costs = kernel.moves(X, found.cluster, halves)
            out.append(rows_of((lo, hi), ids, found, cell).assign(k=k, moved=list(costs[0]), most=list(costs[1])))
        return pd.concat(out, ignore_index=True)

    return _apart(cells).groupBy("class_lo", "class_hi", "cell").applyInPandas(run, ASSIGNMENT + ", k int, moved array<double>, most array<double>")


def _apart(cells: DataFrame) -> DataFrame:
    """A count of partitions keeps classes and cells apart that are small in bytes and long in work."""
    spark = cells.sparkSession
    return cells.repartition(max(8 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "class_lo", "class_hi", "cell")


def _parts(most: int):
    """How many parts rows and work of a class (n_rows, n_all) need; work falls with the square."""
    work = F.sqrt(F.col("n_rows").cast("double") * F.col("n_all") / LOCAL_WORK)
    return F.greatest(F.ceil(F.col("n_all") / F.lit(float(most))), F.ceil(work))


def _with_cells(rows: DataFrame, k: int, most: int, rounds: int = 8) -> DataFrame:
    """Adds `cell`: 0 where the class fits a task; else its part of a cut into strips by mean x and strips into cells by mean y, so that
    near trajectories share a cell and every cell has at least k rows. Cells that are still too large are cut again."""
    from ..plans.pipeline import store

    mean = lambda a: F.aggregate(a, F.lit(0.0), lambda s, v: s + v) / F.size(a)
    own = ["class_lo", "class_hi", "traj_id"]
    # Cuts look at two numbers of a trajectory; its coordinates come to its cell at the end.
    cells = rows.select(*own, F.lit(0).cast("long").alias("cell"), F.size("xs").cast("long").alias("n"), mean(F.col("xs")).alias("mx"), mean(F.col("ys")).alias("my"))
    for _ in range(rounds):
        cells = store(_cut_cells(cells, k, most), "cells")
        # Driver round trip: one number says whether a cell has to be cut again. A cell of under 4k rows can't be.
        sizes = cells.groupBy("class_lo", "class_hi", "cell").agg(F.sum(F.col("n") * 2).alias("n_all"), F.count("*").alias("n_rows"))
        if sizes.where((_parts(most) > 1) & (F.col("n_rows") >= 4 * k)).isEmpty():
            break
    return rows.join(cells.select(*own, "cell"), own)


def _cut_cells(rows: DataFrame, k: int, most: int) -> DataFrame:
    own = ["class_lo", "class_hi", "cell"]
    sizes = rows.groupBy(*own).agg(F.count("*").alias("n_rows"), F.sum(F.col("n") * 2).alias("n_all"))
    sizes = sizes.withColumn("parts", F.greatest(F.lit(1), F.least(_parts(most), F.floor(F.col("n_rows") / (2 * k)), F.lit(4096))).cast("long"))
    spread = rows.join(sizes.select(*own, "parts"), own)
    large = spread.where("parts > 1")
    # Two levels of quantiles from sketches, no sort of a class.
    ranks = F.lit([i / 64 for i in range(1, 64)])
    side = F.ceil(F.sqrt(F.col("parts"))).cast("int")
    xcut = large.groupBy(*own).agg(F.percentile_approx("mx", ranks, 1000).alias("xq"))
    stripped = large.join(xcut, own).withColumn("strip", F.floor(F.size(F.filter("xq", lambda q: q < F.col("mx"))) * side / 64).cast("long"))
    stripped = _joined(stripped, own, "strip", k)
    ycut = stripped.groupBy(*own, "strip").agg(F.percentile_approx("my", ranks, 1000).alias("yq"), F.count("*").alias("n_strip"))
    placed = stripped.join(ycut, [*own, "strip"])
    down = F.greatest(F.lit(1), F.least(F.ceil(F.col("parts") / side).cast("long"), F.floor(F.col("n_strip") / (2 * k))))
    placed = placed.withColumn("place", F.floor(F.size(F.filter("yq", lambda q: q < F.col("my"))) * down / 64).cast("long"))
    placed = _joined(placed, [*own, "strip"], "place", k).withColumn("cell", F.col("cell") * 4097 + 1 + F.col("strip") * 64 + F.col("place"))
    keep = rows.columns
    return spread.where("parts <= 1").select(*keep).unionByName(placed.select(*keep))


def _joined(rows: DataFrame, group: list[str], part: str, k: int) -> DataFrame:
    """Parts of a group that have fewer than k rows (ties, skew) join the group's largest part, which has k or more: there are at least
    2k rows for each part."""
    sizes = rows.groupBy(*group, part).agg(F.count("*").alias("n_part"))
    largest = sizes.groupBy(*group).agg(F.max(F.struct("n_part", (-F.col(part)).alias("least"))).alias("most"))
    to = sizes.join(largest, group).select(*group, part, F.when(F.col("n_part") < k, -F.col("most.least")).otherwise(F.col(part)).alias("to"))
    return rows.join(to, [*group, part]).drop(part).withColumnRenamed("to", part)


def cluster_with(vectors: DataFrame, scheme: Callable[[np.ndarray, int], np.ndarray], k: int, most: int = LOCAL_COORDINATES) -> DataFrame:
    """(class_lo, class_hi, traj_id, cluster_id, role) by any kernel that maps (vectors, k) to group labels; classes below k are trash.

    A group's id is its smallest trajectory id. A class too large for a task is cut into cells first, as for the capped greedy.
    """
    held = vectors.groupBy("class_lo", "class_hi").agg(F.sum(F.size("xs").cast("long") * 2).alias("n_all"), F.count("*").alias("n_rows"))
    cut = (held.agg(F.max(_parts(most))).first()[0] or 0) > 1
    cells = _with_cells(vectors, k, most) if cut else vectors.withColumn("cell", F.lit(0).cast("long"))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        if len(ids) < k:
            named, role = [None] * len(ids), "small_class"
        else:
            label = np.asarray(scheme(X, k))
            least = {c: ids[label == c].min() for c in np.unique(label) if c >= 0}
            named, role = [least.get(c) for c in label], "member"
        return pd.DataFrame({"class_lo": key[0], "class_hi": key[1], "traj_id": ids, "cluster_id": pd.array(named, dtype="Int64"), "role": role})

    return cells.groupBy("class_lo", "class_hi", "cell").applyInPandas(run, "class_lo long, class_hi long, traj_id long, cluster_id long, role string")


def schemes_with(vectors: DataFrame, schemes: dict[str, Callable[[np.ndarray, int], np.ndarray]], ks: Iterable[int], delta: float, most: int = LOCAL_COORDINATES) -> DataFrame:
    """(k, scheme, kept, squares, moved, far, there, seconds): every kernel at every k as cluster_with groups the rows, and what a pull of
    its groups costs (kernel.pulled; there: points that stay). A kernel at one k is a task of its own for each class or cell, where its
    groups are measured as well, so that neither groups nor points are sent on. seconds are the kernel's own, summed over classes."""
    held = vectors.groupBy("class_lo", "class_hi").agg(F.sum(F.size("xs").cast("long") * 2).alias("n_all"), F.count("*").alias("n_rows"))
    # Driver round trip: one number says whether any class has to be cut.
    cut, rows, ks = (held.agg(F.max(_parts(most))).first()[0] or 0) > 1, None, tuple(ks)
    for k in ks:
        cells = _with_cells(vectors, k, most) if cut else vectors.withColumn("cell", F.lit(0).cast("long"))
        cells = cells.withColumn("k", F.lit(k))
        rows = cells if rows is None else rows.unionByName(cells)
    rows = rows.withColumn("scheme", F.explode(F.array(*(F.lit(name) for name in schemes))))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        k, name, start = int(key[0]), key[1], time.perf_counter()
        label = np.asarray(schemes[name](X, k)) if len(ids) >= k else np.full(len(ids), -1)
        took = time.perf_counter() - start
        kept, squares, moved, far = kernel.pulled(X, label, delta)
        return pd.DataFrame({"k": [k], "scheme": name, "kept": kept, "squares": squares, "moved": moved, "far": far, "there": kept * (X.shape[1] // 2), "seconds": took})

    own = ["k", "scheme", "class_lo", "class_hi", "cell"]
    # A count of partitions keeps groups apart that are small in bytes and long in work.
    found = rows.repartition(8 * len(ks) * len(schemes), *own).groupBy(*own).applyInPandas(
        run, "k int, scheme string, kept long, squares long, moved double, far double, there long, seconds double",
    )
    return found.groupBy("k", "scheme").agg(F.max("far").alias("far"), *(F.sum(c).alias(c) for c in ("kept", "squares", "moved", "there", "seconds")))


def fixed_radius_pass(vectors: DataFrame, k: int, radius: float) -> DataFrame:
    """One sweep at a given cap, without relaxation."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        return rows_of(key, ids, kernel.one_pass(kernel.Distances(X), k, radius))

    return vectors.groupBy("class_lo", "class_hi").applyInPandas(run, ASSIGNMENT)


def cluster_by_edits(points: DataFrame, k: int, eps: float, max_trash: float | None = None, r0: float = 0.5, relax: float = 1.5, most: int | None = None, coordinates: int = EDIT_COORDINATES) -> DataFrame:
    """The capped greedy assignment by edit distance on real sequences, which tolerates shifts in time: whole trajectories of any
    span, untrimmed, as one class, whatever their number: it is never cut, so that results don't depend on its size. Above `coordinates` the
    task keeps rows of distances within a budget and computes others again; below, all of them. With `most`, more objects are refused."""
    n = points.select("traj_id").distinct().count()
    if most is not None and n > most:
        raise ValueError(f"{n} objects; edit distances are quadratic, take a part or raise `most`")
    quota = int(n / 10.0 if max_trash is None else max_trash)
    traces = points.groupBy("traj_id").agg(F.array_sort(F.collect_list(F.struct("t", "x", "y"))).alias("trace"))
    rows = traces.select(F.lit(0).cast("long").alias("class_lo"), "traj_id", F.col("trace.x").alias("xs"), F.col("trace.y").alias("ys"))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("traj_id", kind="stable")
        ids = frame["traj_id"].to_numpy()
        if len(ids) < k:
            return rows_of((0, 0), ids, kernel.Assignment(np.full(len(ids), -1), ["small_class"] * len(ids), np.full(len(ids), np.nan), 0.0, 0))
        sequences = [np.stack([x, y], 1) for x, y in zip(frame["xs"], frame["ys"])]
        kept = 8 * len(ids) ** 2 if 2 * sum(map(len, sequences)) <= coordinates else kernel.ROW_CACHE_BYTES
        return rows_of((0, 0), ids, kernel.grown(kernel.EditDistances(sequences, eps, kept), k, quota, r0, relax, True))

    return rows.groupBy("class_lo").applyInPandas(run, ASSIGNMENT).select("traj_id", "cluster_id", "role", "dist", "radius", "pass")


def attach_leftovers(pool: DataFrame, pivots: DataFrame, radius: float) -> DataFrame:
    """(traj_id, pivot, d, kept): each leftover's nearest pivot of its class, ties by id; kept within the radius.

    Pivots of a class go by an equi-join on the class; leftovers are spread by id before it.
    """
    from ..functions.geometry import vector_distance

    p = pivots.select("class_lo", "class_hi", F.col("traj_id").alias("pivot"), F.col("xs").alias("pxs"), F.col("ys").alias("pys"))
    d = vector_distance(F.col("xs"), F.col("ys"), F.col("pxs"), F.col("pys"))
    near = pool.join(p, ["class_lo", "class_hi"]).withColumn("d", d).groupBy("traj_id").agg(F.min(F.struct("d", "pivot")).alias("best"))
    return near.select("traj_id", F.col("best.pivot").alias("pivot"), F.col("best.d").alias("d"), (F.col("best.d") <= radius).alias("kept"))


def split_large(vectors: DataFrame, assignment: DataFrame, k: int, most: int = SPLIT_COORDINATES) -> DataFrame:
    """Clusters of 2k or more rows cut to sizes k..2k-1. One of more coordinates than `most` is cut into cells of k rows or more first."""
    rows = vectors.select("traj_id", "xs", "ys").join(assignment.select("traj_id", "cluster_id"), "traj_id").where("cluster_id IS NOT NULL")
    rows = rows.withColumns({"class_lo": F.col("cluster_id"), "class_hi": F.col("cluster_id")})
    held = rows.groupBy("class_lo", "class_hi").agg(F.sum(F.size("xs").cast("long") * 2).alias("n_all"), F.count("*").alias("n_rows"))
    # Driver round trip: one number says whether any cluster has to be cut.
    cut = (held.where(F.col("n_rows") >= 4 * k).agg(F.max(_parts(most))).first()[0] or 0) > 1
    rows = _with_cells(rows, k, most) if cut else rows.withColumn("cell", F.lit(0).cast("long"))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        label = kernel.split_oversize(X, np.zeros(len(ids), int), k)
        least = [ids[label == c].min() for c in label]
        return pd.DataFrame({"traj_id": ids, "cluster_id": least, "was": key[0]})

    return rows.groupBy("cluster_id", "cell").applyInPandas(run, "traj_id long, cluster_id long, was long")


def centres(points: DataFrame, group: str, kind: str) -> DataFrame:
    """(group, t, cx, cy) per tick: 'mean', 'geomedian' (least summed distance) or 'mbc' (smallest circle)."""
    if kind == "mean":
        return points.groupBy(group, "t").agg(F.avg("x").alias("cx"), F.avg("y").alias("cy"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for trace in batch.column(2).to_pylist():
                P = np.array(sorted((p["x"], p["y"]) for p in trace), float)
                out.append(kernel.geometric_median(P) if kind == "geomedian" else kernel.smallest_circle(P)[:2])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([float(c[0]) for c in out], pa.float64()), pa.array([float(c[1]) for c in out], pa.float64())],
                [group, "t", "cx", "cy"],
            )

    gathered = points.groupBy(group, "t").agg(F.collect_list(F.struct("x", "y")).alias("trace"))
    return gathered.mapInArrow(run, f"`{group}` {points.schema[group].dataType.simpleString()}, t long, cx double, cy double")
