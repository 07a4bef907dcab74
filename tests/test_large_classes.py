"""Kernels and operators on classes and clusters too large for one task."""

import numpy as np
import pytest

from tubeanon.baselines.kernels import condense, exact_groups, group_report
from tubeanon.operators import blocks, clustering, kernel


@pytest.mark.parametrize("n, k", [(40, 2), (61, 4), (200, 3)])
def test_surest_pairs_first_as_by_a_full_sort(n, k, monkeypatch):
    monkeypatch.setattr(kernel, "SHORT", 3)
    X = np.random.default_rng(n).normal(0, 1, (n, 6))
    centres = X[:: max(n // (n // k), 1)][: n // k]
    d, m = kernel._square_distances(X, centres), len(centres)
    room, want = np.full(m, k), np.full(n, -1)
    for flat in np.argsort(d, axis=None, kind="stable"):
        i, c = divmod(int(flat), m)
        if want[i] < 0 and room[c] > 0:
            want[i], room[c] = c, room[c] - 1
    assert kernel._surest_first(X, centres, k).tolist() == want.tolist()


def traces(spark, n=70):
    r = np.random.default_rng(3)
    seqs = [r.integers(0, 6, (int(r.integers(1, 12)), 2)).astype(float) for _ in range(n)]
    rows = [(i, s[:, 0].tolist(), s[:, 1].tolist()) for i, s in enumerate(seqs)]
    return seqs, spark.createDataFrame(rows, "traj_id long, xs array<double>, ys array<double>")


def test_edit_distances_of_all_pairs_by_blocks(spark):
    seqs, df = traces(spark)
    want = {(a, b): kernel.edit_distance(seqs[a], seqs[b], 1.0) for a in range(len(seqs)) for b in range(a + 1, len(seqs))}
    got = blocks.edits(df, 1.0, block=30).collect()
    assert {(r.a, r.b): r.edr for r in got} == want and len(got) == len(want)


def test_clustering_by_edits_has_no_most(spark):
    seqs, _ = traces(spark)
    points = spark.createDataFrame([(i, t, float(x), float(y)) for i, s in enumerate(seqs) for t, (x, y) in enumerate(s)], "traj_id long, t long, x double, y double")
    a = clustering.cluster_by_edits(points, 3, 1.0, coordinates=300).toPandas()
    assert sorted(a.traj_id) == list(range(len(seqs))) and a.cluster_id.isna().sum() <= len(seqs) // 10
    assert a.dropna(subset="cluster_id").groupby("cluster_id").size().min() >= 3 and not (a.dist > a.radius).any()


def test_large_clusters_are_split_by_cells(spark):
    X = np.random.default_rng(5).normal(0, 1, (150, 8))
    v = spark.createDataFrame([(i, x[:4].tolist(), x[4:].tolist(), i % 2) for i, x in enumerate(X)], "traj_id long, xs array<double>, ys array<double>, cluster_id long")
    got = clustering.split_large(v.drop("cluster_id"), v.select("traj_id", "cluster_id"), 4, most=200).toPandas()
    assert sorted(got.traj_id) == list(range(150)) and got.groupby("cluster_id").size().between(4, 7).all()
    assert (got.was == got.traj_id % 2).all()


def k_member_by_loops(X, k):
    out, means, at = np.full(len(X), -1), [], None
    while (out < 0).sum() >= k:
        far = np.sqrt(((X - (X.mean(0) if at is None else X[at])) ** 2).sum(1))
        at = int(np.argmax(np.where(out < 0, far, -1.0)))
        mean = X[at].copy()
        out[at] = len(means)
        for size in range(1, k):
            i = int(np.argmin(np.where(out < 0, np.sqrt(((X - mean) ** 2).sum(1)), np.inf)))
            out[i], mean = len(means), (mean * size + X[i]) / (size + 1)
        means.append(mean)
    for i in np.flatnonzero(out < 0):
        out[i] = int(np.argmin([((X[i] - m) ** 2).sum() for m in means]))
    return out


@pytest.mark.parametrize("k", [2, 3, 8])
@pytest.mark.parametrize("whole", [False, True])
def test_k_member_as_by_loops(k, whole):
    X = np.random.default_rng(k).normal(0, 1, (120, 6))
    X = np.round(X) if whole else X  # whole numbers: many ties and copies
    assert kernel.k_member(X, k).tolist() == k_member_by_loops(X, k).tolist()


def test_plain_greedy_computes_no_row_twice(monkeypatch):
    X = np.random.default_rng(1).normal(0, 1, (101, 4))
    want = kernel.greedy_plain(X, 2).cluster.tolist()
    calls, row = [], kernel.Distances.to
    monkeypatch.setattr(kernel.Distances, "to", lambda self, p: calls.append(1) or row(self, p))
    monkeypatch.setattr(kernel, "ROW_CACHE_BYTES", 0)
    monkeypatch.setattr(kernel.Distances.__init__, "__defaults__", (0,))
    assert kernel.greedy_plain(X, 2).cluster.tolist() == want and len(calls) <= 53


@pytest.mark.parametrize("most", [None, 300])
def test_schemes_in_one_pass_measure_what_their_releases_cost(spark, monkeypatch, most):
    from tubeanon.operators import classes
    from tubeanon.plans import workloads as W
    from tubeanon.plans.pipeline import two_stage

    r = np.random.default_rng(4)
    # Two classes of many objects, and one too small for any set.
    span = lambda i: (0, 5) if i < 40 else (2, 9) if i < 61 else (1, 3)
    points = spark.createDataFrame([(i, t, float(r.normal()), float(r.normal())) for i in range(62) for t in range(*span(i))], "traj_id long, t long, x double, y double").cache()
    if most:
        monkeypatch.setattr(clustering.schemes_with, "__defaults__", (most,))
    got = {(row[0], row[1], row[3]): row[4] for row in W.schemes(points, 1, (2, 4), 0.3)}
    delta, most = 0.3 * W.half_diagonal(points), most or clustering.LOCAL_COORDINATES
    kinds = {"random": kernel.random_groups, "k_member": kernel.k_member, "bisecting": kernel.bisecting}
    for k in (2, 4):
        for name, scheme in kinds.items():
            release = two_stage(classes.trim_to_period(points, 1), k, delta, lambda v, kk, scheme=scheme: clustering.cluster_with(v, scheme, kk, most))
            for measure, value in W.quality(points, release, 62).items():
                assert got[name, k, measure] == pytest.approx(value, rel=1e-9), (name, k, measure)
    assert len(got) == 2 * 5 * 6 and all(v >= 0 for v in got.values())


def exact_groups_by_loops(X, k):
    out, g, left = np.full(len(X), -1), 0, np.arange(len(X))
    while len(left) >= k:
        p = int(np.argmax(kernel.Distances(X[left]).to(X[left].mean(0))))
        d = kernel.Distances(X[left]).to(X[left][p])
        d[p] = -1
        pick = np.argsort(d, kind="stable")[:k]
        out[left[pick]], g = g, g + 1
        left = np.delete(left, pick)
    out[left] = max(g - 1, 0)
    return out


@pytest.mark.parametrize("k", [1, 2, 3, 8])
@pytest.mark.parametrize("whole", [False, True])
def test_groups_of_exactly_k_as_by_loops(k, whole):
    X = np.random.default_rng(k).normal(0, 1, (203, 6))
    X = np.round(X) if whole else X  # whole numbers: many ties and copies
    assert exact_groups(X, k).tolist() == exact_groups_by_loops(X, k).tolist()


@pytest.mark.parametrize("k, most", [(3, 200), (7, 400), (5, 10**6)])
def test_condensation_by_cells_has_as_many_groups_and_objects(spark, k, most):
    X = np.random.default_rng(2).normal(0, 1, (161, 8))
    rows = [(0, i // 150, i, x[:4].tolist(), x[4:].tolist()) for i, x in enumerate(X)]
    v = spark.createDataFrame(rows, "class_lo long, class_hi long, traj_id long, xs array<double>, ys array<double>")
    got = condense(v, k, most=most).toPandas()
    sizes = got.groupby(["class_hi", "cell", "group"]).size()
    assert sizes.min() >= k and (sizes.groupby("class_hi").size() == [150 // k, 11 // k]).all() and len(got) == 161
    assert (got.cell.nunique() > 1) == (most < 1000)
    for hi, part in got.groupby("class_hi"):
        mean = np.concatenate([np.stack(part["xs"].to_list()).mean(0), np.stack(part["ys"].to_list()).mean(0)])
        assert mean == pytest.approx(X[:150].mean(0) if hi == 0 else X[150:].mean(0), abs=1e-9)
    assert group_report(v, k, most=most).count() == len(sizes)


def test_releases_beside_others_are_looked_at_once_for_both_counts(spark):
    from tubeanon.operators import measures, ranges
    from tubeanon.plans import workloads as W
    from tubeanon.plans.pipeline import tube_anonymize

    r = np.random.default_rng(6)
    points = spark.createDataFrame([(i, t, float(r.normal()), float(r.normal())) for i in range(40) for t in range(i % 2, 12)], "traj_id long, t long, x double, y double").cache()
    got = {(row[0], row[3]): row[4] for row in W.beside_others(points, 1, (4,), 0.3)}
    delta = 0.3 * W.half_diagonal(points)
    regions = ranges.make_regions(points, 100, 0.05, 0.5, 2, 8)
    tube = tube_anonymize(points, 4, delta, 1).published.cache()
    for name, count in (("possibly_sometime_error", ranges.q_possible), ("definitely_always_error", ranges.q_definite)):
        want = measures.range_distortion(count(points, regions, delta), count(tube, regions, delta)).first()["avg_err"]
        assert got["tube", name] == pytest.approx(want, abs=1e-12)
    assert got["tube", "information_distortion"] == pytest.approx(measures.info_distortion(points, tube).first()["id"])
    assert got["tube", "objects_kept"] == tube.select("traj_id").distinct().count() / 40 and got["condensation", "objects_kept"] == 1.0 and len(got) == 11
