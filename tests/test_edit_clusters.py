"""Clustering by edit distance: one class, never cut, whatever its size."""

import numpy as np
import pytest

from tubeanon.operators import clustering, kernel


@pytest.mark.parametrize("budget", [None, 0])
def test_results_do_not_depend_on_what_is_kept(spark, monkeypatch, budget):
    r = np.random.default_rng(3)
    seqs = [r.integers(0, 6, (int(r.integers(1, 12)), 2)).astype(float) for _ in range(70)]
    points = spark.createDataFrame([(i, t, float(x), float(y)) for i, s in enumerate(seqs) for t, (x, y) in enumerate(s)], "traj_id long, t long, x double, y double")
    d = np.array([[kernel.edit_distance(a, b, 1.0) for b in seqs] for a in seqs], float)
    D = kernel.EditDistances(seqs, 1.0, kernel.ROW_CACHE_BYTES if budget is None else budget)
    off = d + np.diag([np.inf] * 70)
    assert (D.nearest() == off.min(1)).all() and (D.centre() == d[d.sum(0).argmin()]).all()
    want = kernel.grown(D, 3, 7, 0.5, 1.5, True)
    for coordinates in (300, 10**6):
        got = clustering.cluster_by_edits(points, 3, 1.0, coordinates=coordinates).toPandas().sort_values("traj_id")
        assert got.cluster_id.fillna(-1).astype(int).tolist() == want.cluster.tolist() and got.role.tolist() == want.role
        assert np.array_equal(got.dist, want.dist, equal_nan=True) and set(got.radius) == {want.radius}
