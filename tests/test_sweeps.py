"""One clustering for several k and delta, with what a pull moves measured where sets are made."""

import numpy as np
import pytest

from tubeanon.operators import classes, clustering, kernel, translate, vectors
from tubeanon.plans import workloads as W
from tubeanon.plans.pipeline import assign, prepare, tube_anonymize

from .conftest import path_points


def alike(a, b):
    return a.cluster.tolist() == b.cluster.tolist() and a.role == b.role and np.array_equal(a.dist, b.dist, equal_nan=True) and (a.radius, a.passes) == (b.radius, b.passes)


@pytest.mark.parametrize("levels", [None, 0])
@pytest.mark.parametrize("kind", ["spread", "ties", "copies", "far", "same"])
def test_products_decide_as_rows_of_distances(kind, levels):
    r = np.random.default_rng(7)
    X = r.normal(0, 1, (160, 14))
    X = {"spread": X + 1e5, "ties": np.round(X), "copies": np.repeat(X[:32], 5, 0), "far": X * np.where(np.arange(160) == 3, 1e4, 1.0)[:, None], "same": X * 0 + 3}[kind]
    for k in (2, 3, 8):
        want = kernel.grown(kernel.Distances(X), k, 16, 0.02, 1.1, True)
        assert alike(kernel.grown(kernel.Products(X, levels=levels), k, 16, 0.02, 1.1, True), want)
        for radius in (0.7 * want.radius, np.inf):
            assert alike(kernel.one_pass(kernel.Products(X, levels=levels), k, radius), kernel.one_pass(kernel.Distances(X), k, radius))


def walks(spark, n=48, seed=3):
    r = np.random.default_rng(seed)
    return path_points(spark, {i: r.uniform(0, 40, (9 + i % 2, 2)).cumsum(0) for i in range(n)}, first=1).cache()


def test_objects_hold_what_a_trim_leaves_and_all_points(spark):
    points = walks(spark).unionByName(path_points(spark, {90: [(900, -5)]}, first=3))
    ready = prepare(points, 4)
    want = vectors.to_vectors(classes.trim_to_period(points, 4))
    assert sorted(map(str, ready.vectors.select(*want.columns).collect())) == sorted(map(str, want.collect()))
    trimmed = classes.trim_to_period(points, 4)
    assert sorted(map(tuple, ready.trimmed.select(*trimmed.columns).collect())) == sorted(map(tuple, trimmed.collect()))
    assert "Window" not in ready.trimmed._jdf.queryExecution().toString()
    assert (ready.total, ready.n) == (49, points.count()) and ready.diag == pytest.approx(W.half_diagonal(points), rel=1e-12)


def test_mixed_deltas_and_a_common_one_share_a_clustering(spark, monkeypatch):
    points, calls, was = walks(spark), [], clustering.cluster_classes_by
    monkeypatch.setattr(clustering, "cluster_classes_by", lambda *a, **m: calls.append(1) or was(*a, **m))
    got = {(row[0], row[3]): row[4] for row in W.mixed_delta(points, 4, (4,), 0.1)}
    assert len(calls) == 1 and len(got) == 4
    base = 0.1 * W.half_diagonal(points)
    r = tube_anonymize(points, 4, 0.0, 4)
    own = r.assignment.withColumn("delta", base * (1 + r.assignment.traj_id % 3))
    trimmed = r.trimmed.select("traj_id", "t", "x", "y")
    for name, moved in (("mixed", translate.pull_into_tube(trimmed, own, delta_col="delta", moved=True)), ("common", translate.pull_into_tube(trimmed, own, base, moved=True))):
        want = moved.agg({"moved": "max"}).first()[0], moved.agg({"moved": "sum"}).first()[0]
        assert (got[name, "largest_move"], got[name, "translation"]) == pytest.approx(want, rel=1e-9)


@pytest.mark.parametrize("most", [clustering.LOCAL_COORDINATES, 300])
def test_a_sweep_clusters_once_for_every_k(spark, monkeypatch, most):
    points, calls, was = walks(spark), [], clustering.cluster_classes_by
    monkeypatch.setattr(clustering, "cluster_classes_by", lambda *a, **m: calls.append(a[2]) or was(*a, **m))
    got = {(k, share, m): v for _, k, share, m, v in W.sweep(points, 4, (2, 4), (0.0, 0.1), most=most)}
    assert calls == [(2, 4)]
    for k in (2, 4):
        ready = assign(prepare(points, 4), (2, 4), most=most)
        assert ready.found.where(f"k = {k} AND cluster_id IS NOT NULL").groupBy("cluster_id").count().agg({"count": "min"}).first()[0] >= k
        for share in (0.0, 0.1):
            r = tube_anonymize(points, k, share * ready.diag, 4, most=most, ready=ready)
            for m, v in W.quality(points, r, 48).items():
                assert got[k, share, m] == pytest.approx(v, rel=1e-9), (k, share, m)
