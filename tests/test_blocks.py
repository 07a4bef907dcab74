"""Operators on all pairs by blocks, against brute force and against the plans by cells."""

import numpy as np
import pytest

from tubeanon.baselines import suppress
from tubeanon.operators import blocks, verify


def made(spark, n=90, ticks=6, seed=1, copies=5):
    """Vectors of two classes that stand close together, the first ones exact copies."""
    X = np.random.default_rng(seed).normal(0, 1, (n, 2 * ticks))
    X[:copies] = X[0]
    rows = [(0, i % 2 if i >= copies else 0, i, x[:ticks].tolist(), x[ticks:].tolist()) for i, x in enumerate(X)]
    return X, [r[1] for r in rows], spark.createDataFrame(rows, "class_lo long, class_hi long, traj_id long, xs array<double>, ys array<double>")


def brute(X, cls, delta):
    d, t = X[:, None] - X[None], X.shape[1] // 2
    gap = np.sqrt((d[..., :t] ** 2 + d[..., t:] ** 2).max(-1))
    return gap, (gap <= delta) & (np.array(cls)[:, None] == np.array(cls)[None]) & ~np.eye(len(X), dtype=bool)


def test_pairs_by_blocks_are_all_pairs(spark, monkeypatch):
    X, cls, v = made(spark)
    gap, near = brute(X, cls, 2.6)
    want = {(a, b): gap[a, b] for a, b in zip(*np.nonzero(near)) if a < b}
    assert len(want) > 20
    for got in (blocks.near_pairs(v, 2.6, block=20), verify.colocated_pairs(v, 2.6, (0, 1), dense=False), verify.colocated_pairs(v, 2.6)):
        rows = got.collect()
        assert {(r.a, r.b): r.maxd for r in rows} == want and len(rows) == len(want)


def test_cells_that_part_nothing_are_left(spark):
    _, _, v = made(spark)
    assert verify.crowded(v, 2.6, (0, 1)) and not verify.crowded(v, 0.01, (0, 1))
    plan = verify.colocated_pairs(v, 2.6)._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInPandas" in plan and "SortMergeJoin [a" not in plan


@pytest.mark.parametrize("method", ["degree", "disk", "exact"])
@pytest.mark.parametrize("k, delta, listed", [(3, 1.9, 3), (4, 2.4, 4), (5, 2.8, 5)])
def test_suppression_by_lists_is_the_same(spark, method, k, delta, listed):
    _, _, v = made(spark, seed=k)
    delta = delta * 2 if method == "disk" else delta
    want = sorted(r.traj_id for r in suppress.suppress_only(v, k, delta, method, dense=False).collect())
    got = sorted(r.traj_id for r in suppress._by_lists(v, k, delta, method, listed).collect())
    assert want == got and 0 < len(got)


def test_blocks_of_a_class_are_tasks_of_their_own(spark):
    _, _, v = made(spark, copies=0)
    one = v.where("class_hi = 0")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        counts = blocks.near_pairs(one, 2.6, block=10).rdd.mapPartitions(lambda rows: [sum(1 for _ in rows)]).collect()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert sum(c > 0 for c in counts) > 1


def test_nearest_by_blocks_against_loops(spark):
    X, cls, v = made(spark, copies=9)
    want = []
    for i in range(len(X)):
        near = sorted((float(np.sqrt(((X[i] - X[j]) ** 2).sum())), j) for j in range(len(X)) if j != i and cls[j] == cls[i])
        want += [(i, j, round(d, 9), r) for r, (d, j) in enumerate(near[:3], 1)]
    got = sorted((r.traj_id, r.nn, round(r.d, 9), r.rank) for r in blocks.nearest(v, 3, block=17).select("traj_id", "nn", "d", "rank").collect())
    assert [g for g in got] == sorted(want, key=lambda w: (w[0], w[1], w[2], w[3]))


def test_periods_come_from_the_table(spark, sf):
    from tubeanon.queries import QUERIES

    rows = QUERIES["cte_recursive_periods"](spark, sf).collect()
    assert sum(r.n for r in rows) == spark.read.parquet(f"{sf}/events.parquet").count()


@pytest.mark.parametrize("block, room, cells, n_spans", [(100, 1 << 20, 1 << 12, 5), (15, 700, 40, 5), (20, 1 << 20, 1 << 12, 400)])
def test_overlapping_spans_by_blocks_are_all_pairs(spark, block, room, cells, n_spans):
    r = np.random.default_rng(n_spans)
    rows = [(i - 20, int(lo), int(lo) + int(r.integers(0, 6))) for i in range(50) for lo in r.integers(0, 60, int(r.integers(1, n_spans)))]
    of = {i: [(lo, hi) for j, lo, hi in rows if j == i] for i in range(-20, 30)}
    want = {(a, b): sum(p <= v and u <= q for p, q in of[a] for u, v in of[b]) for a in of for b in of if a < b}
    got = blocks.overlaps(spark.createDataFrame([*rows, (None, 1, 2), (7, None, None)], "traj_id long, lo long, hi long"), block, room, cells).collect()
    assert {(x.a, x.b): x.n for x in got} == {p: n for p, n in want.items() if n} and len(got) == sum(n > 0 for n in want.values())


def test_overlapping_trips_shuffle_no_pairs(spark, sf):
    from tubeanon.queries import QUERIES

    plan = QUERIES["join_interval_overlap"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.index("FlatMapGroupsInArrow") < plan.index("Exchange")
