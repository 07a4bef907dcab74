"""Checks of anonymity sets and of whole releases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import dist2d, largest_gap
from . import blocks

#: Points on the rim are off by rounding: distances may exceed their bound by this share.
SLACK = 1e-9


def in_tube(points: DataFrame, centre: DataFrame, r: float) -> DataFrame:
    """(traj_id, inside): whether a trajectory stays within r of the centre curve (t, cx, cy) at all its ticks.

    Straight motion on common ticks makes distances convex between ticks, so ticks decide.
    """
    near = points.join(centre, "t").withColumn("d", dist2d(F.col("x"), F.col("y"), F.col("cx"), F.col("cy")))
    return near.groupBy("traj_id").agg(F.bool_and(F.col("d") <= r).alias("inside"))


#: A candidate by cells costs about as much as so many pairs of two blocks.
CANDIDATE = 16


def crowded(vectors: DataFrame, delta: float, ticks: tuple[int, ...] = (0,)) -> bool:
    """Whether cells of side delta at the chosen ticks leave so many candidates that all pairs by blocks are cheaper."""
    own = ["class_lo", "class_hi", *(f"g{v}{i}" for i in ticks for v in "xy")]
    at = {f"g{v}{i}": F.floor(F.element_at(f"{v}s", i + 1) / delta).cast("long") for i in ticks for v in "xy"}
    cells = vectors.withColumns(at).groupBy(*own).agg(F.count("*").alias("n"))
    around = cells.withColumnRenamed("n", "m")
    for g in own[2:]:
        around = around.withColumn("s", F.explode(F.array(*map(F.lit, (-1, 0, 1))))).withColumn(g, F.col(g) + F.col("s")).drop("s")
    candidates = cells.join(around, own).groupBy("class_lo", "class_hi").agg(F.sum(F.col("n").cast("double") * F.col("m")).alias("c"))
    pairs = cells.groupBy("class_lo", "class_hi").agg(F.sum("n").cast("double").alias("n"))
    # Driver round trip: one row of two numbers.
    r = candidates.join(pairs, ["class_lo", "class_hi"]).agg(F.sum("c").alias("c"), F.sum(F.col("n") * F.col("n")).alias("p")).first()
    return (r["c"] or 0) * CANDIDATE > (r["p"] or 0)


def colocated_pairs(vectors: DataFrame, delta: float, ticks: tuple[int, ...] = (0,), dense: bool | None = None) -> DataFrame:
    """(a, b, maxd) of all pairs within delta of each other at every tick.

    Where cells part the rows too little (dense; decided by counts unless given), all pairs are compared by blocks. Else candidates share or touch a cell of side delta at some chosen ticks (positions of the arrays). Only ids, cells and the positions at
    those ticks are copied to the neighbouring cells; pairs that are apart at a chosen tick go at once, and the arrays come to
    what is left, for the exact test.
    """
    if crowded(vectors, delta, ticks) if dense is None else dense:
        return blocks.near_pairs(vectors, delta)
    cell = lambda c: F.floor(F.col(c) / delta).cast("long")
    at = {f"{v}{i}": F.element_at(f"{v}s", i + 1) for i in ticks for v in "xy"}
    left = vectors.select("class_lo", "class_hi", "traj_id", *(c.alias(n) for n, c in at.items()))
    right, own, near = left, ["class_lo", "class_hi"], F.col("a") < F.col("b")
    steps = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (-1, 0, 1) for b in (-1, 0, 1)])
    for i in ticks:
        left = left.withColumns({f"gx{i}": cell(f"x{i}"), f"gy{i}": cell(f"y{i}")})
        right = right.withColumn("s", F.explode(steps)).withColumns({f"gx{i}": cell(f"x{i}") + F.col("s.a"), f"gy{i}": cell(f"y{i}") + F.col("s.b")}).drop("s")
        own += [f"gx{i}", f"gy{i}"]
        near = near & (dist2d(F.col(f"x{i}"), F.col(f"y{i}"), F.col(f"ox{i}"), F.col(f"oy{i}")) <= delta)
    a = left.withColumnRenamed("traj_id", "a")
    b = right.withColumnRenamed("traj_id", "b").withColumnsRenamed({n: f"o{n}" for n in at})
    pairs = a.join(b, own).where(near).select("a", "b")
    of = lambda x: vectors.select(F.col("traj_id").alias(x), F.col("xs").alias(f"{x}x"), F.col("ys").alias(f"{x}y"))
    both = pairs.join(of("a"), "a").join(of("b"), "b").withColumn("maxd", largest_gap(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")))
    return both.where(F.col("maxd") <= delta).select("a", "b", "maxd")


def cluster_spread(published: DataFrame, assignment: DataFrame) -> DataFrame:
    """(cluster_id, size, spread): members, and the largest distance of two members at any tick.

    Pairs are formed inside a cluster and tick only, and clusters have about k members.
    """
    rows = published.join(assignment.where("cluster_id IS NOT NULL").select("traj_id", "cluster_id"), "traj_id")
    other = rows.select("cluster_id", "t", F.col("traj_id").alias("o"), F.col("x").alias("ox"), F.col("y").alias("oy"))
    pairs = rows.join(other, ["cluster_id", "t"]).where("traj_id <= o")
    d = dist2d(F.col("x"), F.col("y"), F.col("ox"), F.col("oy"))
    return pairs.groupBy("cluster_id").agg(F.count_distinct("traj_id").alias("size"), F.max(d).alias("spread"))


def is_anonymity_set(published: DataFrame, assignment: DataFrame, k: int, delta: float) -> DataFrame:
    """(cluster_id, size, ok): at least k members, all pairs within delta at all ticks."""
    s = cluster_spread(published, assignment)
    return s.select("cluster_id", "size", ((F.col("size") >= k) & (F.col("spread") <= delta * (1 + SLACK) + SLACK)).alias("ok"))


def extent_violations(published: DataFrame, assignment: DataFrame, delta: float) -> DataFrame:
    """Ticks at which a cluster is wider or higher than delta: a check of linear cost that every sound release passes."""
    rows = published.join(assignment.where("cluster_id IS NOT NULL").select("traj_id", "cluster_id"), "traj_id")
    span = rows.groupBy("cluster_id", "t").agg((F.max("x") - F.min("x")).alias("w"), (F.max("y") - F.min("y")).alias("h"))
    limit = delta * (1 + SLACK) + SLACK
    return span.where((F.col("w") > limit) | (F.col("h") > limit))


def verify_release(
    original: DataFrame, published: DataFrame, assignment: DataFrame, k: int, delta: float, pi: int | None = None, quota: int | None = None,
    classed: DataFrame | None = None,
) -> DataFrame:
    """(kind, n): counts of every kind of violation of a release; all are 0 for a sound one.

    With the quota (trash that classes of k or more objects may lose in all) too much trash counts as well, so that a release
    of nothing fails; with the trimmed points, points of kept objects that are not published.
    """
    s = cluster_spread(published, assignment)
    count = lambda df, kind: df.agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "n")
    out = count(s.where(F.col("size") < k), "set_below_k")
    out = out.unionByName(count(s.where(F.col("spread") > delta * (1 + SLACK) + SLACK), "pair_beyond_delta"))
    kept = assignment.where("cluster_id IS NOT NULL").select("traj_id")
    out = out.unionByName(count(published.select("traj_id").distinct().join(kept, "traj_id", "left_anti"), "published_without_set"))
    out = out.unionByName(count(published.join(original.select("traj_id", "t"), ["traj_id", "t"], "left_anti"), "invented_point"))
    if quota is not None:
        lost = assignment.where("cluster_id IS NULL AND role <> 'small_class'").agg(F.greatest(F.count("*") - F.lit(quota), F.lit(0)).alias("n"))
        out = out.unionByName(lost.select(F.lit("trash_beyond_quota").alias("kind"), "n"))
    if classed is not None:
        wanted = classed.join(kept, "traj_id", "left_semi").select("traj_id", "t")
        out = out.unionByName(count(wanted.join(published, ["traj_id", "t"], "left_anti"), "kept_point_lost"))
        # Every object with a class of its own size or more has to be in the assignment.
        out = out.unionByName(count(classed.select("traj_id").distinct().join(assignment.select("traj_id"), "traj_id", "left_anti"), "unassigned"))
    if pi is not None:
        span = published.groupBy("traj_id").agg(F.min("t").alias("lo"), F.max("t").alias("hi"))
        out = out.unionByName(count(span.where((F.col("lo") % pi != 0) | (F.col("hi") % pi != 0)), "span_off_period"))
    return out
