"""Clustering kernels against plain versions, forced ties, hand-made cases."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tubeanon.baselines.kernels import cut_parts, exact_groups, synthetic
from tubeanon.operators import kernel


def plain_pass(X, k, radius):
    """The sweep as sets and loops, without any of the kernel's shortcuts."""
    n = len(X)
    d = lambda a, b: float(np.sqrt(((a - b) ** 2).sum()))
    active, clustered, clusters = set(range(n)), set(), {}
    at = X.mean(0)
    while active:
        p = max(sorted(active), key=lambda i: d(at, X[i]))
        at = X[p]
        near = sorted((i for i in range(n) if i != p and i not in clustered), key=lambda i: (d(X[p], X[i]), i))[: k - 1]
        if len(near) == k - 1 and all(d(X[p], X[i]) <= radius for i in near):
            clusters[p] = {p, *near}
            active -= clusters[p]
            clustered |= clusters[p]
        else:
            active.discard(p)
    cluster = {i: p for p, c in clusters.items() for i in c}
    for i in range(n):
        if i not in cluster and clusters:
            p = min(sorted(clusters), key=lambda p: d(X[p], X[i]))
            if d(X[p], X[i]) <= radius:
                cluster[i] = p
    return [cluster.get(i, -1) for i in range(n)]


@settings(max_examples=120, deadline=None)
@given(st.integers(0, 5000), st.integers(2, 5), st.integers(1, 24), st.floats(0.1, 30))
def test_sweep_equals_plain_version_with_ties(seed, k, n, radius):
    X = np.random.default_rng(seed).integers(0, 5, (n, 2)).astype(float)
    assert kernel.one_pass(kernel.Distances(X), k, radius).cluster.tolist() == plain_pass(X, k, radius)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 5000), st.integers(2, 5), st.integers(6, 40), st.integers(0, 3))
def test_skipping_passes_changes_nothing(seed, k, n, quota):
    X = np.random.default_rng(seed).normal(size=(n, 4))
    a, b = (kernel.capped_greedy(X, k, quota, 0.01, 1.3, skip=s) for s in (True, False))
    assert a.cluster.tolist() == b.cluster.tolist() and a.radius == b.radius and a.passes == b.passes
    sizes = np.unique(a.cluster[a.cluster >= 0], return_counts=True)[1]
    assert (sizes >= k).all() and (a.cluster < 0).sum() <= quota


def test_corners_of_a_square_take_the_smallest_id():
    X = np.array([[0, 0], [0, 2], [2, 0], [2, 2.0]])
    found = kernel.one_pass(kernel.Distances(X), 2, 10)
    assert found.cluster[0] == 0 and found.role[0] == "pivot"


def test_far_outlier_is_trash_within_the_quota_and_absorbed_without():
    X = np.array([[0, 0], [0, 1], [1, 0], [100, 0], [100, 1], [101, 0], [50, 900.0]])
    one = kernel.capped_greedy(X, 3, 1, 0.5, 1.5)
    assert one.cluster[6] == -1 and one.role[6] == "outlier" and (one.cluster[:6] >= 0).all()
    assert (kernel.capped_greedy(X, 3, 0, 0.5, 1.5).cluster >= 0).all()


def test_all_in_one_when_k_is_everything():
    X = np.random.default_rng(0).normal(size=(6, 3))
    assert len(set(kernel.capped_greedy(X, 6, 0, 0.1).cluster)) == 1


@pytest.mark.parametrize("scale,shift", [(3.0, 0.0), (1.0, 50.0)])
def test_moving_and_scaling_space_keeps_the_clusters(scale, shift):
    X = np.random.default_rng(4).normal(size=(40, 6))
    a, b = kernel.capped_greedy(X, 4, 3, 0.01, 1.1), kernel.capped_greedy(X * scale + shift, 4, 3, 0.01 * scale, 1.1)
    assert a.cluster.tolist() == b.cluster.tolist()


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 1000), st.integers(2, 6), st.integers(0, 40))
def test_schemes_make_sets_of_k(seed, k, extra):
    X = np.random.default_rng(seed).normal(size=(k + extra, 4))
    for scheme in (
        kernel.random_groups, kernel.k_member, kernel.balanced_kmeans, kernel.bisecting, lambda X, k: kernel.greedy_plain(X, k).cluster, exact_groups,
        lambda X, k: cut_parts(X, k)[0],
    ):
        label = scheme(X, k)
        assert (label >= 0).all() and np.unique(label, return_counts=True)[1].min() >= k
    parts = kernel.split_oversize(X, np.zeros(len(X), int), k)
    sizes = np.unique(parts, return_counts=True)[1]
    assert sizes.min() >= k and sizes.max() <= 2 * k - 1
    assert np.unique(kernel.balanced_kmeans(X, k), return_counts=True)[1].max() <= 2 * k - 1


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(-9, 9), st.integers(-9, 9)), min_size=1, max_size=12))
def test_smallest_circle_holds_all_and_is_no_larger_than_any_through_pairs_and_triples(points):
    P = np.array(points, float)
    x, y, r = kernel.smallest_circle(P)
    assert (np.hypot(P[:, 0] - x, P[:, 1] - y) <= r * (1 + 1e-9) + 1e-9).all()
    d = np.hypot(*(P[:, None] - P[None]).transpose(2, 0, 1)).max()
    assert d / 2 - 1e-9 <= r <= d / np.sqrt(3) + 1e-9  # Jung's bound


def test_geometric_median_beats_the_mean_on_plain_distance_and_not_on_squares():
    P = np.array([[0, 0], [0, 0], [9, 0.0]])
    m, c = P.mean(0), kernel.geometric_median(P)
    cost = lambda z: np.hypot(*(P - z).T).sum()
    assert cost(m) == 12 and abs(cost(c) - 9) < 1e-6
    assert ((P - m) ** 2).sum() < ((P - c) ** 2).sum()


def test_pairwise_near_is_not_within_half_of_a_centre():
    """An equilateral triangle of side delta: all pairs co-located, but no circle of radius delta/2 holds it."""
    P = np.array([[0, 0], [1, 0], [0.5, np.sqrt(3) / 2]])
    assert kernel.smallest_circle(P)[2] > 0.5 + 0.05


def plain_edit(a, b, eps):
    if not len(a) or not len(b):
        return len(a) + len(b)
    miss = int((np.abs(np.subtract(a[0], b[0])) > eps).any())
    return min(plain_edit(a[1:], b[1:], eps) + miss, plain_edit(a[1:], b, eps) + 1, plain_edit(a, b[1:], eps) + 1)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 3), max_size=5), st.lists(st.integers(0, 3), max_size=5))
def test_edit_distance_against_recursion(a, b):
    p, q = (np.array([(x, 0.0) for x in v], float).reshape(-1, 2) for v in (a, b))
    assert kernel.edit_distance(p, q, 0.5) == plain_edit(p.tolist(), q.tolist(), 0.5)


def test_synthetic_records_keep_mean_and_spread():
    X = np.random.default_rng(2).normal(size=(400, 3)) @ np.array([[3, 1, 0], [0, 1, 0], [0, 0, 0.2]])
    made = synthetic(X, np.random.default_rng(3))
    assert np.allclose(made.mean(0), X.mean(0))
    assert np.allclose(np.cov(made.T), np.cov(X.T), atol=0.2 * np.abs(np.cov(X.T)).max())


def test_bad_parameters_are_refused():
    for k, r0, relax in ((1, 1, 1.5), (2, -1, 1.5), (2, 1, 1.0)):
        with pytest.raises(ValueError):
            kernel.capped_greedy(np.zeros((4, 2)), k, 0, r0, relax)


def test_leftovers_need_each_row_of_distances_once():
    """With a cache of a few rows, attaching computes one more row for each pivot and no more; the result is that of a large cache."""
    X = np.random.default_rng(3).normal(size=(400, 6))
    few, all_ = kernel.Distances(X, budget=8 * 400 * 5), kernel.Distances(X)
    a, b = kernel.one_pass(few, 6, 1.4), kernel.one_pass(all_, 6, 1.4)
    assert (a.cluster == b.cluster).all() and a.role == b.role and "attached" in a.role
    assert few.computed <= all_.computed + len(set(a.cluster.tolist()))


def test_regions_of_median_cuts_by_hand():
    """One cut halves one attribute's region, all others stay whole; members lie in their region."""
    rng = np.random.default_rng(1)
    X = np.concatenate([rng.uniform(0, 1, (80, 9)), rng.uniform(0, 5, (80, 1))], 1)
    part, widths = cut_parts(X, 40)
    whole = np.ptp(X, axis=0)
    assert len(widths) == 2 and all((w == whole).sum() == 9 for w in widths)
    part, widths = cut_parts(X, 5)
    for p, w in enumerate(widths):
        assert (np.ptp(X[part == p], axis=0) <= w + 1e-12).all()
    assert (np.bincount(part) >= 5).all()


def test_many_attributes_stay_whole():
    """Far more attributes than cuts: nearly every point is generalised to the whole domain."""
    X = np.random.default_rng(0).normal(size=(64, 2000))
    _, widths = cut_parts(X, 4)
    assert (widths == np.ptp(X, axis=0)).mean() > 0.99


def test_edit_distances_against_loops():
    rng = np.random.default_rng(2)
    seqs = [rng.integers(0, 4, (int(rng.integers(0, 7)), 2)).astype(float) for _ in range(12)]

    def plain(a, b):
        if not len(a) or not len(b):
            return max(len(a), len(b))
        miss = 0 if (np.abs(a[0] - b[0]) <= 1).all() else 1
        return min(plain(a[1:], b[1:]) + miss, plain(a[1:], b) + 1, plain(a, b[1:]) + 1)

    D = kernel.EditDistances(seqs, 1.0)
    for i, a in enumerate(seqs):
        assert D.row(i).tolist() == [plain(a, b) for b in seqs]
    assert D.centre().tolist() == D.row(int(np.argmin([D.row(i).sum() for i in range(12)]))).tolist()
