"""Range counts made inside tasks against the motion of single rows."""

import numpy as np
import pytest

from tubeanon.operators import ranges, translate
from tubeanon.plans import workloads as W
from tubeanon.plans.pipeline import tube_anonymize

from .conftest import path_points


def test_looks_of_a_task_are_the_motion(spark):
    r = np.random.default_rng(5)
    rows = [(i, int(t), float(x), float(y)) for i in range(25) for t in np.flatnonzero(r.random(30) < 0.6) for x, y in [r.uniform(0, 50, 2)]] + [(90, 12, 25.0, 25.0)]
    points = spark.createDataFrame(rows, "traj_id long, t long, x double, y double").cache()
    regions = ranges.make_regions(points, 60, 0.1, 0.9, 2, 8)
    want = {(m.qid, m.traj_id): (m.dmin, m.dmax, m.covers) for m in ranges.motion(points, regions).collect()}
    frame, q = points.toPandas().sort_values(["traj_id", "t"]), regions.orderBy("qid").toPandas()
    ids, owner = np.unique(frame["traj_id"].to_numpy(), return_inverse=True)
    segs = ranges.segments_of(owner, *(frame[c].to_numpy() for c in ("t", "x", "y")))
    got = {}
    for at, there, near, far, covers in ranges.looks(segs, len(ids), {c: q[c].to_numpy() for c in ("cx", "cy", "tb", "te")}):
        got |= {(int(q["qid"][at]), int(ids[o])): (a, b, bool(c)) for o, a, b, c in zip(there, near, far, covers)}
    assert got.keys() == want.keys() and any(c for _, _, c in got.values()) and not all(c for _, _, c in got.values())
    for key, (a, b, c) in want.items():
        assert got[key][:2] == pytest.approx((a, b), rel=1e-9, abs=1e-9) and got[key][2] == c


@pytest.mark.parametrize("half", [0.0, 0.7, 99.0])
def test_arrays_are_pulled_as_points_are(spark, half):
    r = np.random.default_rng(2)
    X, Y = r.uniform(0, 3, (5, 6)), r.uniform(0, 3, (5, 6))
    points = path_points(spark, {i: list(zip(X[i], Y[i])) for i in range(5)})
    sets = points.select("traj_id").distinct().selectExpr("traj_id", "0L AS cluster_id")
    x, y = translate.pull_vectors(X, Y, X.mean(0), Y.mean(0), half)
    for p in translate.pull_into_tube(points, sets, 2 * half).collect():
        assert (p.x, p.y) == pytest.approx((x[p.traj_id, p.t], y[p.traj_id, p.t]), abs=1e-12)


def test_all_ranges_of_radii_and_both_counts_by_one_look(spark, monkeypatch):
    from tubeanon.operators import measures

    r = np.random.default_rng(10)
    points = path_points(spark, {i: r.uniform(0, 40, (9 + i % 3, 2)).cumsum(0) for i in range(30)}).cache()
    monkeypatch.setattr(W, "TASK_POINTS", 12)  # many tasks
    g, radii = W.grid(points, 4, (2, 4), (0.0, 0.1)), ((0.01, 0.1), (0.2, 0.9))
    got = {(s, k, share, m): v for s, k, share, m, v in W.range_error_of(points, g, 40, radii, ("near", "wide"))}
    assert len(got) == 2 * 2 * 2 * 2
    for setting, (lo, hi) in zip(("near", "wide"), radii):
        regions = ranges.make_regions(points, 40, lo, hi, 2, 8)
        release, delta = tube_anonymize(points, 4, 0.1 * g.ready.diag, 4), 0.1 * g.ready.diag
        for m, q in (("possibly_sometime_error", ranges.q_possible), ("definitely_always_error", ranges.q_definite)):
            want = measures.range_distortion(q(points, regions, delta), q(release.published, regions, delta)).first()["avg_err"]
            assert got[setting, 4, 0.1, m] == pytest.approx(want, abs=1e-12)
