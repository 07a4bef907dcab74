"""The experiments: how each measure moves with k, delta and the other parameters, on the given tables.

Deltas and query radii are shares of a dataset's half-diagonal. Every function returns rows (k, delta, measure, value); trends
are reported, and asserted only where they hold by construction.

A grid over k and delta has one clustering job, as the clustering doesn't depend on delta; its runs are pulled, measured and queried
where the sets are.
"""

from __future__ import annotations

import time
from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import kernels, suppress
from ..operators import classes, clustering, kernel, measures, ranges, translate, vectors
from ..sources import views
from .pipeline import Ready, Release, assign, prepare, store, tube_anonymize

#: The grid of the experiments: set sizes, and deltas as shares of the half-diagonal.
KS, SHARES = (2, 4, 8, 16, 32), (0.0, 0.003, 0.01, 0.03, 0.1, 0.3)
SCHEMA = "setting string, k int, delta double, measure string, value double"


def half_diagonal(points: DataFrame) -> float:
    return vectors.box(points).first()[0]


def rows(spark: SparkSession, found: Iterable[tuple]) -> DataFrame:
    return spark.createDataFrame([(str(s), int(k), float(d), str(m), None if v is None else float(v)) for s, k, d, m, v in found], SCHEMA)


def quality(points: DataFrame, release: Release, total: int) -> dict[str, float]:
    """Discernibility, largest move, translation, information distortion, trash rate of one release."""
    loss = measures.info_distortion(points, release.published).first()
    gone = release.assignment.where("cluster_id IS NULL").count()
    kept = release.assignment.count() - gone
    return {
        "discernibility": measures.discernibility(release.assignment, total).first()[0],
        "largest_move": loss["omega"],
        "information_distortion": loss["id"],
        "translation": measures.total_translation(points, release.published).first()[0] or 0.0,
        "trash_rate": (total - kept) / total,
    }


@dataclass
class Grid:
    """runs: (k, share, delta) by number; ready: the assignment of every k, which the pulls of all runs start from; total: objects."""

    runs: list[tuple[int, float, float]]
    ready: Ready
    total: int


def grid(points: DataFrame, pi: int, ks: Iterable[int], shares: Iterable[float], **more) -> Grid:
    ks, ready = tuple(ks), prepare(points.select("traj_id", "t", "x", "y"), pi)
    runs = [(k, share, share * ready.diag) for k in ks for share in shares]
    return Grid(runs, assign(ready, ks, **more), ready.total)


def sweep(points: DataFrame, pi: int, ks: Iterable[int], shares: Iterable[float], setting: str = "", losses: bool = True, **more) -> list[tuple]:
    """All measures for every k and delta: discernibility, largest move, information distortion, translation, trash rate; without
    losses the first and the last alone.

    One clustering of a class serves every k and delta, and the moves are measured where its sets are made.
    """
    shares, ks, out = tuple(shares), tuple(ks), []
    ready = prepare(points.select("traj_id", "t", "x", "y"), pi, keep=lambda objects: store(objects, "points"))
    total, n = ready.total, ready.n
    ready = assign(ready, ks, deltas=[share * ready.diag for share in shares] if losses else (), **more)
    moved = [f(F.col(c)[i]).alias(f"{c}{i}") for i in range(len(shares)) for c, f in (("moved", F.sum), ("most", F.max))] if losses else []
    there = F.sum(F.col("class_hi") - F.col("class_lo") + 1)
    sets = ready.found.where("cluster_id IS NOT NULL").groupBy("k").agg(F.count("*").alias("kept"), there.alias("there"), *moved)
    by_k = {r["k"]: r.asDict() for r in sets.collect()}
    for k in ks:
        r, base = by_k.get(k, {}), tube_anonymize(points, k, 0.0, pi, ready=ready, **more)
        same = {"discernibility": measures.discernibility(base.assignment, total).first()[0], "trash_rate": (total - r.get("kept", 0)) / total}
        for i, share in enumerate(shares):
            one = dict(same)
            if losses:
                omega, moved_ = r.get(f"most{i}") or 0.0, r.get(f"moved{i}") or 0.0
                one |= {"largest_move": omega, "information_distortion": moved_ + (n - r.get("there", 0)) * omega, "translation": moved_}
            out += [(setting, k, share, m, v) for m, v in one.items()]
    return out


#: Range predicates of the two counting queries.
COUNTS = ("possibly_sometime_error", "definitely_always_error")


def range_error(points: DataFrame, pi: int, ks: Iterable[int], shares: Iterable[float], n: int, rmin: float, rmax: float, setting: str = "") -> list[tuple]:
    """Average error of both counts over n regions of 2 to 8 ticks, for every k and delta."""
    points = store(points.select("traj_id", "t", "x", "y"), "points")
    return range_error_of(points, grid(points, pi, ks, shares), n, ((rmin, rmax),), (setting,))


#: Points of a task that counts: objects of the data, or sets of one k.
TASK_POINTS = 250_000


def range_error_of(points: DataFrame, g: Grid, n: int, radii: Iterable[tuple[float, float]], settings: Iterable[str], kinds: Iterable[str] = ()) -> list[tuple]:
    """The same on a grid that is there, for several ranges of radii and of the named counts (all, if none is named). Regions of different
    radii share their centres and intervals, so that one look at the motion serves all ranges. Sets are pulled where their motion is
    looked at: only counts leave a task, neither points nor pairs."""
    radii, kinds, runs = tuple(radii), tuple(kinds) or tuple(COUNTS), g.runs
    # Driver round trip: the regions, whose number is given.
    made = [ranges.make_regions(points, n, lo, hi, 2, 8).orderBy("qid").toPandas() for lo, hi in radii]
    regions = {c: made[0][c].to_numpy() for c in ("qid", "cx", "cy", "tb", "te")} | {"r": [m["r"].to_numpy() for m in made]}
    deltas = np.array([d for _, _, d in runs])
    hits = {
        "possibly_sometime_error": lambda near, far, covers, r, d: near <= r + d, "definitely_always_error": lambda near, far, covers, r, d: covers & (far <= r - d),
    }

    def counted(segs: tuple, objects: int, run_of: np.ndarray | None) -> pd.DataFrame:
        """Hits by region, range, count and run; without runs of their own, objects are looked at for the delta of every run."""
        out = []
        for q, there, near, far, covers in ranges.looks(segs, objects, regions):
            for i, r in enumerate(regions["r"]):
                for j, kind in enumerate(kinds):
                    if run_of is None:
                        each = {d: int(hits[kind](near, far, covers, r[q], d).sum()) for d in set(deltas.tolist())}
                        found = np.array([each[d] for d in deltas.tolist()])
                    else:
                        run = run_of[there]
                        found = np.bincount(run[hits[kind](near, far, covers, r[q], deltas[run])], minlength=len(runs))
                    out += [(q, i, j, run, int(found[run])) for run in np.flatnonzero(found)]
        return pd.DataFrame(out, columns=["q", "i", "j", "run", "n"])

    def as_they_are(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["traj_id", "t"], kind="stable")
        ids, owner = np.unique(frame["traj_id"].to_numpy(), return_inverse=True)
        return counted(ranges.segments_of(owner, *(frame[c].to_numpy() for c in ("t", "x", "y"))), len(ids), None)

    def pulled(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        """Sets of one k: their objects once for each run of that k."""
        own = [i for i, run in enumerate(runs) if run[0] == key[0]]
        owners, ticks, xs, ys, run_of = [], [], [], [], []
        for _, part in frame.groupby("cluster_id", sort=True):
            part = part.sort_values("traj_id", kind="stable")
            X, Y = np.stack(part["xs"].to_list()), np.stack(part["ys"].to_list())
            cx, cy, t = X.mean(0), Y.mean(0), np.concatenate(part["ts"].to_list())
            for i in own:
                x, y = translate.pull_vectors(X, Y, cx, cy, deltas[i] / 2)
                owners.append(np.repeat(np.arange(len(run_of), len(run_of) + len(X)), X.shape[1]))
                ticks.append(t), xs.append(x.ravel()), ys.append(y.ravel())
                run_of += [i] * len(X)
        return counted(ranges.segments_of(*map(np.concatenate, (owners, ticks, xs, ys))), len(run_of), np.array(run_of))

    parts, schema = max(16, -(-g.ready.n // TASK_POINTS)), "q long, i int, j int, run int, n long"
    part = lambda c: F.pmod(F.xxhash64(c), F.lit(parts)).alias("part")
    truth = points.select("traj_id", "t", "x", "y", part("traj_id")).repartition(parts, "part").groupBy("part").applyInPandas(as_they_are, schema)
    sets = g.ready.found.where("cluster_id IS NOT NULL").select("k", "cluster_id", "traj_id", part("cluster_id"))
    sets = sets.join(g.ready.objects.select("traj_id", "ts", "xs", "ys"), "traj_id")
    after = sets.repartition(parts * len({k for k, _, _ in runs}), "k", "part").groupBy("k", "part").applyInPandas(pulled, schema)
    own = ["q", "i", "j", "run"]
    a, b = (c.groupBy(*own).agg(F.sum("n").alias(name)) for c, name in ((truth, "a"), (after, "b")))
    both = a.join(b, own, "full").na.fill(0, ["a", "b"])  # regions that neither counts anything in have no error
    most = F.greatest("a", "b")
    err = both.groupBy("i", "j", "run").agg((F.sum(F.abs(F.col("a") - F.col("b")) / most) / n).alias("e"))
    found = {(r["i"], r["j"], r["run"]): r["e"] for r in err.collect()}
    return [
        (setting, k, share, kind, found.get((i, j, run), 0.0))
        for i, setting in enumerate(settings) for j, kind in enumerate(kinds) for run, (k, share, _) in enumerate(runs)
    ]


def run_time(points: DataFrame, pi: int, ks: Iterable[int], shares: Iterable[float], setting: str = "") -> list[tuple]:
    """Wall seconds of the whole method, written to a sink that drops the rows."""
    points = store(points.select("traj_id", "t", "x", "y"), "points")  # so that no run pays for the sampling
    diag, out = half_diagonal(points), []
    for k in ks:
        for share in shares:
            start = time.time()
            tube_anonymize(points, k, share * diag, pi).published.write.format("noop").mode("overwrite").save()
            out.append((setting, k, share, "seconds", time.time() - start))
    return out


def schemes(points: DataFrame, pi: int, ks: Iterable[int], share: float) -> list[tuple]:
    """Other clusterings under the same two-stage method, all in one pass. A pull moves a point at distance d from its centre by
    d - delta / 2, if that is positive, so that groups are measured where they are made. seconds are those of the clustering."""
    size = points.agg(F.count_distinct("traj_id").alias("total"), F.count("*").alias("n")).first()
    total, n, ks, delta, out = size["total"], size["n"], tuple(ks), share * (half_diagonal(points) or 0.0), []
    kinds = {
        "random": kernel.random_groups, "k_member": kernel.k_member, "balanced_kmeans": kernel.balanced_kmeans, "bisecting": kernel.bisecting,
        "greedy": lambda X, k: kernel.greedy_plain(X, k).cluster,
    }
    v = store(vectors.to_vectors(classes.trim_to_period(points, pi)), "vectors")
    found = {(r["k"], r["scheme"]): r for r in clustering.schemes_with(v, kinds, ks, delta).collect()}
    for k in ks:
        for name in kinds:
            r = found[k, name]
            omega = max(r["far"] - delta / 2, 0.0)
            measured = {
                "discernibility": r["squares"] + (total - r["kept"]) * total, "largest_move": omega,
                "information_distortion": r["moved"] + (n - r["there"]) * omega, "translation": r["moved"], "trash_rate": (total - r["kept"]) / total,
                "seconds": r["seconds"],
            }
            out += [(name, k, share, m, value) for m, value in measured.items()]
    return out


def collapse(points: DataFrame, pi: int, ks: Iterable[int], setting: str) -> list[tuple]:
    """Share of points that median cuts leave with the whole, 90 % and half of the domain."""
    v = store(vectors.to_vectors(classes.trim_to_period(points, pi)), "vectors")
    out = []
    for k in ks:
        for share in (1.0, 0.9, 0.5):
            r = kernels.wide_share(v, k, share).first()
            out.append((setting, k, share, "wide_share", (r["wide"] or 0) / max(r["points"] or 0, 1)))
    return out


def beside_others(points: DataFrame, pi: int, ks: Iterable[int], share: float) -> list[tuple]:
    """The method, suppression alone and condensation: how many objects stay, and what the range counts lose. Each release is looked at
    once for both counts; only the tube's moved points and the synthetic vectors are stored."""
    size = points.agg(F.count_distinct("traj_id").alias("total"), F.count("*").alias("n")).first()
    total, n, delta, out = size["total"], size["n"], share * half_diagonal(points), []
    classed = classes.trim_to_period(points, pi)
    v = store(vectors.to_vectors(classed), "vectors")
    regions = store(ranges.make_regions(points, 100, 0.05, 0.5, 2, 8), "regions")
    counted = lambda released: store(ranges.q_both(released.select("traj_id", "t", "x", "y"), regions, delta), "counts")
    truth = counted(points)
    for k in ks:
        kept = suppress.suppress_only(v, k, delta, "degree")
        r = tube_anonymize(points, k, delta, pi)
        tube = store(translate.pull_into_tube(r.trimmed.select("traj_id", "t", "x", "y"), r.assignment, delta, moved=True), "tube")
        loss = tube.agg(F.count("*").alias("there"), F.sum("moved").alias("moved"), F.max("moved").alias("omega")).first()
        held = store(kernels.condense(v, k), "fakes")
        fakes = held.select(
            F.xxhash64("class_lo", "class_hi", "cell", "group", "fake").alias("traj_id"), "class_lo", F.posexplode(F.arrays_zip("xs", "ys")).alias("i", "p"),
        )
        fakes = fakes.select("traj_id", (F.col("class_lo") + F.col("i")).alias("t"), F.col("p.xs").alias("x"), F.col("p.ys").alias("y"))
        # What suppression leaves is not moved, so that the largest move, the price of a point that is gone, is 0. Synthetic objects
        # are nobody's.
        lost = {"tube": (loss["moved"] or 0.0) + (n - loss["there"]) * (loss["omega"] or 0.0), "suppression": 0.0}
        for name, published, objects in (
            ("tube", tube, r.assignment.where("cluster_id IS NOT NULL").count()), ("suppression", classed.join(kept, "traj_id", "left_semi"), kept.count()),
            ("condensation", fakes, held.count()),
        ):
            after = counted(published)
            out.append((name, k, share, "objects_kept", objects / total))
            for measure, c in (("possibly_sometime_error", "possible"), ("definitely_always_error", "definite")):
                one = lambda of, c=c: of.select("qid", F.col(c).alias("n"))
                out.append((name, k, share, measure, measures.range_distortion(one(truth), one(after)).first()["avg_err"]))
            out += [(name, k, share, "information_distortion", lost[name])] if name in lost else []
    return out


def mixed_delta(points: DataFrame, pi: int, ks: Iterable[int], share: float) -> list[tuple]:
    """Objects of three different deltas against one common delta of the least kind. Neither changes the clustering, whose sets are
    pulled both ways where they are made."""
    ks, out = tuple(ks), []
    ready = prepare(points.select("traj_id", "t", "x", "y", (1 + F.col("traj_id") % 3).alias("times")), pi, own="times")
    base = share * ready.diag
    ready.vectors = ready.vectors.withColumn("delta", base * F.col("times"))
    found = assign(ready, ks, deltas=(base,), own="delta").found
    cost = [f(F.col(c)[i]).alias(f"{c}{i}") for i in (0, 1) for c, f in (("moved", F.sum), ("most", F.max))]
    by_k = {r["k"]: r.asDict() for r in found.where("cluster_id IS NOT NULL").groupBy("k").agg(*cost).collect()}
    for k in ks:
        for name, i in (("mixed", 1), ("common", 0)):
            r = by_k.get(k, {})
            out += [(name, k, share, "largest_move", r.get(f"most{i}") or 0.0), (name, k, share, "translation", r.get(f"moved{i}") or 0.0)]
    return out


def periods(points: DataFrame, pis: Iterable[int], k: int = 4) -> list[tuple]:
    """Classes, cut points and trash by trim period."""
    total, n, out = points.select("traj_id").distinct().count(), points.count(), []
    for pi in pis:
        classed = classes.trim_to_period(points, pi)
        sizes = classes.class_sizes(classed, k)
        s = sizes.agg(F.count("*").alias("c"), F.sum(F.when(F.col("eligible"), F.col("pop")).otherwise(0)).alias("in")).first()
        out += [
            (f"pi={pi}", k, 0, "classes", s["c"]), (f"pi={pi}", k, 0, "cut_share", 1 - classed.count() / n),
            (f"pi={pi}", k, 0, "outside_share", 1 - (s["in"] or 0) / total),
        ]
    return out


def supplier_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators import resample

    return resample.resample(views.as_raw(views.supplier_points(spark, sf_dir)))

