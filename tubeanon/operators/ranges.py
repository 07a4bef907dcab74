"""Range predicates over uncertain motion and the counting queries on them.

A region is a circle (cx, cy, r) with an interval [tb, te]. Everything that the six predicates need of an object and a region
is its least and greatest distance from the centre inside the interval and whether it covers the interval: motion is straight
between ticks, so the least distance is a point-segment distance and the greatest stands at an end of a clipped segment.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import lerp, segment_distance2

#: Regions up to this number are broadcast to a nested loop; more are met by an equi-join on cell and time bucket.
BROADCAST_REGIONS = 256
BUCKET = 16


def segments(points: DataFrame) -> DataFrame:
    """(traj_id, t, x, y, t2, x2, y2) of each pair of following samples; a lone sample is a segment of no length."""
    w = Window.partitionBy("traj_id").orderBy("t")
    s = points.select(
        "traj_id", "t", "x", "y", F.lead("t").over(w).alias("t2"), F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2"),
        F.lag("t").over(w).alias("t0"),
    )
    alone = F.col("t2").isNull() & F.col("t0").isNull()
    s = s.where(F.col("t2").isNotNull() | alone)
    return s.select("traj_id", "t", "x", "y", F.coalesce("t2", "t").alias("t2"), F.coalesce("x2", "x").alias("x2"), F.coalesce("y2", "y").alias("y2"))


def make_regions(points: DataFrame, n: int, rmin: float, rmax: float, dmin: int, dmax: int) -> DataFrame:
    """n regions spread over the points' box and time span by integer congruences on qid; radii are shares of the half-diagonal."""
    w, h = F.max("x") - F.min("x"), F.max("y") - F.min("y")
    s = points.agg(
        F.min("x").alias("x0"), F.min("y").alias("y0"), w.alias("w"), h.alias("h"), (F.sqrt(w * w + h * h) / 2).alias("semi"), F.min("t").alias("t0"),
        F.max("t").alias("t1"),
    )
    q = points.sparkSession.range(n).select(F.col("id").alias("qid"))
    part = lambda a, b, m: ((F.col("qid") * a + b) % m) / float(m)
    tb = F.col("t0") + (F.col("qid") * 131 + 7) % F.greatest(F.col("t1") - F.col("t0") - dmax, F.lit(1))
    out = q.crossJoin(s).select(
        "qid", (F.col("x0") + F.col("w") * part(7919, 13, 1009)).alias("cx"), (F.col("y0") + F.col("h") * part(6007, 5, 997)).alias("cy"),
        (F.col("semi") * (F.lit(rmin) + (rmax - rmin) * part(389, 3, 101))).alias("r"), tb.alias("tb"),
    )
    return out.withColumn("te", F.col("tb") + dmin + F.col("qid") % (dmax - dmin + 1))


def _met(segs: DataFrame, regions: DataFrame, reach: float | None, most: int, cell: float | None = None) -> DataFrame:
    """Segments (t..t2; x, y, x2, y2) with the regions whose interval they touch; with a reach, those out of the region's box
    widened by it may be left out."""
    touch = (F.col("t") <= F.col("te")) & (F.col("t2") >= F.col("tb"))
    if regions.limit(most + 1).count() <= most:
        return segs.join(F.broadcast(regions), touch)
    steps = lambda lo, hi, w: F.sequence(F.floor(lo / w).cast("long"), F.floor(hi / w).cast("long"))
    sides = {"gt": ((F.col("t"), F.col("t2")), (F.col("tb"), F.col("te")), BUCKET)}
    if reach is not None:
        # Driver round trip: one number, the mean reach, as the cell's size.
        cell = cell or 2 * ((regions.agg(F.avg("r")).first()[0] or 0.0) + reach) or 1.0
        for g, v, w in (("gx", "x", "cx"), ("gy", "y", "cy")):
            sides[g] = ((F.least(v, f"{v}2"), F.greatest(v, f"{v}2")), (F.col(w) - F.col("r") - reach, F.col(w) + F.col("r") + reach), cell)
    left, right, once = segs, regions, touch
    for g, (of_segment, of_region, w) in sides.items():
        left, right = left.withColumn(g, F.explode(steps(*of_segment, w))), right.withColumn(g, F.explode(steps(*of_region, w)))
        # A meeting counts in the later of the two first cells only, so no pair comes twice.
        once = once & (F.col(g) == F.floor(F.greatest(of_segment[0], of_region[0]) / w))
    return left.join(right, list(sides)).where(once).drop(*sides)


def motion(
    points: DataFrame, regions: DataFrame, mode: str = "segments", reach: float | None = None, most: int = BROADCAST_REGIONS,
    cell: float | None = None,
) -> DataFrame:
    """(qid, traj_id, r, dmin, dmax, covers) of objects that exist at some time of a region's interval.

    mode 'segments' is continuous; 'ticks' looks at samples only. With a reach, motion farther than it from the region's box may be
    missing: dmin is right up to r + reach, and covers is false where a part of the interval is missing.
    """
    if mode == "ticks":
        m = points.select("traj_id", "t", F.col("t").alias("t2"), "x", "y", F.col("x").alias("x2"), F.col("y").alias("y2"))
        m = _met(m, regions, reach, most, cell)
        dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
        m = m.withColumns({"near": dx * dx + dy * dy, "far": dx * dx + dy * dy, "a": F.col("t").cast("double"), "b": F.col("t").cast("double")})
    elif mode == "segments":
        m = _met(segments(points), regions, reach, most, cell).withColumns({"a": F.greatest("t", "tb").cast("double"), "b": F.least("t2", "te").cast("double")})
        span = F.col("t2") > F.col("t")
        at = lambda v, when: F.when(span, lerp(F.col(v), F.col(f"{v}2"), when, F.col("t"), F.col("t2"))).otherwise(F.col(v))
        m = m.withColumns({"ax": at("x", F.col("a")), "ay": at("y", F.col("a")), "bx": at("x", F.col("b")), "by": at("y", F.col("b"))})
        end = lambda p: (F.col(f"{p}x") - F.col("cx")) * (F.col(f"{p}x") - F.col("cx")) + (F.col(f"{p}y") - F.col("cy")) * (F.col(f"{p}y") - F.col("cy"))
        m = m.withColumns({"near": segment_distance2(F.col("cx"), F.col("cy"), F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")), "far": F.greatest(end("a"), end("b"))})
    else:
        raise ValueError("mode is 'segments' or 'ticks'")
    g = m.groupBy("qid", "traj_id").agg(
        F.first("r").alias("r"), F.first("tb").alias("tb"), F.first("te").alias("te"), F.sqrt(F.min("near")).alias("dmin"),
        F.sqrt(F.max("far")).alias("dmax"), F.min("a").alias("a"), F.max("b").alias("b"), F.sum(F.col("b") - F.col("a")).alias("length"),
    )
    whole = (F.col("a") <= F.col("tb")) & (F.col("b") >= F.col("te"))
    covers = whole if mode == "ticks" else whole & (F.col("length") >= F.col("te") - F.col("tb"))
    return g.select("qid", "traj_id", "r", "dmin", "dmax", covers.alias("covers"))


#: Each predicate over (r, dmin, dmax, covers) for an uncertainty of d. Definitely-sometime is the sampled reading.
PREDICATES = {
    "possibly_sometime": lambda d: F.col("dmin") <= F.col("r") + d,
    "possibly_always": lambda d: F.col("covers") & (F.col("dmax") <= F.col("r") + d),
    "always_possibly": lambda d: F.col("covers") & (F.col("dmax") <= F.col("r") + d),
    "sometime_definitely": lambda d: F.col("dmin") <= F.col("r") - d,
    "definitely_sometime": lambda d: F.col("dmin") <= F.col("r") - d,
    "definitely_always": lambda d: F.col("covers") & (F.col("dmax") <= F.col("r") - d),
}


def matches(
    points: DataFrame, regions: DataFrame, predicate: str, delta: float, mode: str = "segments", most: int = BROADCAST_REGIONS,
    cell: float | None = None,
) -> DataFrame:
    """(qid, traj_id) for which the predicate holds. Every predicate holds only for motion within r + delta of a centre; on samples,
    though, a gap may be a sample out of reach, so predicates that cover the interval look at all of them."""
    if predicate == "definitely_sometime" and mode != "ticks":
        raise ValueError("definitely_sometime is decided on samples: mode='ticks'")
    far = mode == "ticks" and predicate in ("possibly_always", "always_possibly", "definitely_always")
    return motion(points, regions, mode, None if far else float(delta), most, cell).where(PREDICATES[predicate](F.lit(float(delta)))).select("qid", "traj_id")


def counts(found: DataFrame, regions: DataFrame) -> DataFrame:
    """(qid, n) for every region; a region that nothing matches counts 0."""
    n = found.groupBy("qid").agg(F.count("*").alias("n"))
    return regions.select("qid").join(n, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))


def q_possible(points: DataFrame, regions: DataFrame, delta: float, mode: str = "segments", most: int = BROADCAST_REGIONS, cell: float | None = None) -> DataFrame:
    """(qid, n): objects possibly sometime inside. Up to `most` regions go by broadcast, more by a join on (cell, bucket)."""
    return counts(matches(points, regions, "possibly_sometime", delta, mode, most, cell), regions)


def q_definite(points: DataFrame, regions: DataFrame, delta: float, mode: str = "segments", most: int = BROADCAST_REGIONS, cell: float | None = None) -> DataFrame:
    """(qid, n): objects definitely always inside."""
    return counts(matches(points, regions, "definitely_always", delta, mode, most, cell), regions)


def q_both(points: DataFrame, regions: DataFrame, delta: float) -> DataFrame:
    """(qid, possible, definite) for every region: q_possible and q_definite by one look at the motion."""
    of = {c: F.count_if(PREDICATES[p](F.lit(float(delta)))) for c, p in (("possible", "possibly_sometime"), ("definite", "definitely_always"))}
    n = motion(points, regions, reach=float(delta)).groupBy("qid").agg(*(v.alias(c) for c, v in of.items()))
    return regions.select("qid").join(n, "qid", "left").na.fill(0, list(of))


def segments_of(owner: np.ndarray, t: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, ...]:
    """segments() of rows in order of (owner, t), as (owner, t, x, y, t2, x2, y2) in order of t."""
    same = owner[1:] == owner[:-1]
    a, alone = np.flatnonzero(same), np.flatnonzero(~(np.append(same, False) | np.append(False, same)))
    a, b = np.append(a, alone), np.append(a + 1, alone)
    order = np.argsort(t[a], kind="stable")
    a, b = a[order], b[order]
    return owner[a], t[a], x[a], y[a], t[b], x[b], y[b]


def looks(segs: tuple[np.ndarray, ...], objects: int, regions: dict[str, np.ndarray]) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """motion() of the segments of a task: (region's place, owners, dmin, dmax, covers) of the owners (0 to objects - 1) that exist at some
    time of the region's interval. Segments stand in order of time, so that a region looks at those of its interval alone."""
    owner, t, x, y, t2, x2, y2 = segs
    longest = (t2 - t).max(initial=0)
    near, far, first, last, length = (np.empty(objects) for _ in range(5))
    for q, (cx, cy, tb, te) in enumerate(zip(*(regions[c].tolist() for c in ("cx", "cy", "tb", "te")))):
        s = slice(np.searchsorted(t, tb - longest, "left"), np.searchsorted(t, te, "right"))
        at = s.start + np.flatnonzero(t2[s] >= tb)
        if not len(at):
            continue
        o, lo, hi, px, py, qx, qy = owner[at], t[at], t2[at], x[at], y[at], x2[at], y2[at]
        a, b, span = np.maximum(lo, tb).astype(float), np.minimum(hi, te).astype(float), hi > lo
        steps = np.where(span, hi - lo, 1)
        ax, ay, bx, by = (np.where(span, u + (v - u) * (w - lo) / steps, u) for w in (a, b) for u, v in ((px, qx), (py, qy)))
        dx, dy = bx - ax, by - ay
        norm = dx * dx + dy * dy
        share = np.where(norm > 0, np.clip(((cx - ax) * dx + (cy - ay) * dy) / np.where(norm > 0, norm, 1.0), 0.0, 1.0), 0.0)
        nx, ny = ax + share * dx - cx, ay + share * dy - cy
        end = np.maximum((ax - cx) * (ax - cx) + (ay - cy) * (ay - cy), (bx - cx) * (bx - cx) + (by - cy) * (by - cy))
        near.fill(np.inf), far.fill(-np.inf), first.fill(np.inf), last.fill(-np.inf)
        np.minimum.at(near, o, nx * nx + ny * ny), np.maximum.at(far, o, end), np.minimum.at(first, o, a), np.maximum.at(last, o, b)
        length = np.bincount(o, b - a, objects)
        there = np.flatnonzero(near < np.inf)
        covers = (first[there] <= tb) & (last[there] >= te) & (length[there] >= te - tb)
        yield q, there, np.sqrt(near[there]), np.sqrt(far[there]), covers
