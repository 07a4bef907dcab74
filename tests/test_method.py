"""The method on hand-made data: trimming, translation, measures, predicates, guarantees."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.conftest import path_points
from tubeanon.baselines import simple, suppress
from tubeanon.operators import classes, clustering, measures, ranges, resample, translate, vectors, verify
from tubeanon.plans.pipeline import tube_anonymize
from tubeanon.streaming import jobs


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


def test_trim_cuts_to_the_period_or_drops(spark):
    spans = {1: (1, 59), 2: (0, 120), 3: (61, 119), 4: (59, 121)}
    points = spark.createDataFrame([(i, t, 0.0, 0.0) for i, (a, b) in spans.items() for t in range(a, b + 1)], "traj_id long, t long, x double, y double")
    got = classes.trim_to_period(points, 60)
    assert rows(
        got.groupBy("traj_id", "class_lo", "class_hi").agg(F.min("t").alias("a"), F.max("t").alias("b")), "traj_id", "class_lo", "class_hi", "a", "b",
    ) == [(2, 0, 120, 0, 120), (4, 60, 120, 60, 120)]


def test_trim_by_occurring_samples(spark):
    points = spark.createDataFrame([(1, t, 0.0, 0.0) for t in (1, 5, 11, 20, 29, 40, 41)], "traj_id long, t long, x double, y double")
    grid, own = (classes.trim_to_period(points, 10, b).select("class_lo", "class_hi").first() for b in ("grid", "occurring"))
    assert tuple(grid) == (10, 40) and tuple(own) == (20, 40)


def test_resample_keeps_a_last_sample_on_the_grid_and_never_counts_down(spark):
    raw = spark.createDataFrame([(1, 0.5, 0.0, 0.0), (1, 0.7, 1.0, 0.0), (1, 3.0, 24.0, 0.0), (2, 1.5, 0.0, 0.0)], "traj_id long, h double, x double, y double")
    assert [(r.t, round(r.x, 9)) for r in resample.resample(raw).orderBy("t").collect()] == [(1, 4.0), (2, 14.0), (3, 24.0)]
    assert resample.resample(raw, max_gap=1.0).count() == 1


def test_plan_of_sampling_and_trimming_has_one_exchange(spark):
    raw = spark.createDataFrame([(1, 0.5, 0.0, 0.0)], "traj_id long, h double, x double, y double")
    plan = classes.trim_to_period(resample.resample(raw), 24)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1


def test_pull_moves_only_what_is_outside(spark):
    points = path_points(spark, {1: [(0, 0)], 2: [(4, 0)], 3: [(2, 1)]})
    a = spark.createDataFrame([(i, 1) for i in (1, 2, 3)], "traj_id long, cluster_id long")
    got = {r.traj_id: (r.x, r.y) for r in translate.pull_into_tube(points, a, 2.0).collect()}
    assert got[3] == (2.0, 1.0)
    for i in (1, 2):
        assert abs(np.hypot(got[i][0] - 2, got[i][1] - 1 / 3) - 1) < 1e-12
    assert all(np.allclose((r.x, r.y), (2, 1 / 3)) for r in translate.pull_into_tube(points, a, 0.0).collect())
    same = translate.pull_into_tube(points, a, 1e9)
    assert rows(same, "traj_id", "x", "y") == rows(points, "traj_id", "x", "y")


def test_measures_by_hand(spark):
    a = spark.createDataFrame([(i, 1 if i < 3 else 2 if i < 7 else None) for i in range(9)], "traj_id long, cluster_id long")
    assert measures.discernibility(a, 9).first()[0] == 9 + 16 + 2 * 9
    assert measures.discernibility(a.where("cluster_id IS NOT NULL"), 9).first()[0] == 43  # absent objects are trash, too
    original = path_points(spark, {1: [(0, 0)] * 5, 2: [(0, 0)] * 5})
    published = path_points(spark, {2: [(3, 4)] * 3})
    assert dict(rows(measures.traj_distortion(original, published, 7.0), "traj_id", "id")) == {1: 5 * 7.0, 2: 3 * 5.0 + 2 * 7.0}
    assert tuple(measures.info_distortion(original, published).first()) == (5.0, 15.0 + 7 * 5.0)
    n = spark.createDataFrame([(0, 4), (1, 0), (2, 1)], "qid long, n long")
    m = spark.createDataFrame([(0, 3), (1, 0), (2, 0)], "qid long, n long")
    assert tuple(measures.range_distortion(n, m).first()) == (pytest.approx((0.25 + 0 + 1) / 3), 3)


@pytest.mark.parametrize("x,possible,definite", [(7.0, True, True), (7.1, True, False), (13.0, True, False), (13.1, False, False)])
def test_predicates_at_their_bounds(spark, x, possible, definite):
    points = path_points(spark, {1: [(x, 0)] * 4})
    region = spark.createDataFrame([(0, 0.0, 0.0, 10.0, 1, 2)], "qid long, cx double, cy double, r double, tb long, te long")
    for mode in ("segments", "ticks"):
        assert ranges.q_possible(points, region, 3.0, mode).first()["n"] == possible
        assert ranges.q_definite(points, region, 3.0, mode).first()["n"] == definite


def test_predicates_against_dense_sampling_and_their_implications(spark):
    rng = np.random.default_rng(8)
    paths = {i: rng.uniform(-20, 20, (7, 2)).cumsum(0) / 2 for i in range(30)}
    points = path_points(spark, paths)
    regions = [(q, *map(float, rng.uniform(-15, 15, 2)), float(rng.uniform(3, 30)), int(a), int(a + rng.integers(0, 4))) for q, a in enumerate(rng.integers(-1, 6, 25))]
    df, delta = spark.createDataFrame(regions, "qid long, cx double, cy double, r double, tb long, te long"), 2.5
    got = {p: set(rows(ranges.matches(points, df, p, delta), "qid", "traj_id")) for p in ranges.PREDICATES if p != "definitely_sometime"}
    want = {p: set() for p in got}
    for q, cx, cy, r, tb, te in regions:
        for i, p in paths.items():
            ts = np.linspace(max(tb, 0), min(te, 6), 2001)
            if tb > 6 or te < 0:
                continue
            d = np.hypot(np.interp(ts, range(7), p[:, 0]) - cx, np.interp(ts, range(7), p[:, 1]) - cy)
            whole = tb >= 0 and te <= 6
            for name, ok in (
                ("possibly_sometime", d.min() <= r + delta), ("sometime_definitely", d.min() <= r - delta),
                ("possibly_always", whole and d.max() <= r + delta), ("always_possibly", whole and d.max() <= r + delta),
                ("definitely_always", whole and d.max() <= r - delta),
            ):
                if ok:
                    want[name].add((q, i))
    for name in got:
        assert len(got[name] ^ want[name]) <= 1, name  # sampling may miss a touch
    assert got["definitely_always"] <= got["sometime_definitely"] <= got["possibly_sometime"]
    assert got["definitely_always"] <= got["possibly_always"] == got["always_possibly"] <= got["possibly_sometime"]
    sampled = set(rows(ranges.matches(points, df, "definitely_sometime", delta, "ticks"), "qid", "traj_id"))
    assert sampled <= got["sometime_definitely"]
    with pytest.raises(ValueError):
        ranges.matches(points, df, "definitely_sometime", delta)


def test_three_plans_of_the_counts_agree(spark):
    rng = np.random.default_rng(1)
    points = path_points(spark, {i: rng.uniform(0, 100, (30, 2)) for i in range(20)})
    regions = ranges.make_regions(points, 30, 0.05, 1.4, 1, 20)
    for q in (ranges.q_possible, ranges.q_definite):
        for mode in ("segments", "ticks"):
            want = rows(q(points, regions, 3.0, mode), "qid", "n")
            for cell in (None, 15.0, 1000.0):
                assert rows(q(points, regions, 3.0, mode, most=0, cell=cell), "qid", "n") == want
            by_bucket = ranges.motion(points, regions, mode, most=0).where(ranges.PREDICATES["possibly_sometime" if q is ranges.q_possible else "definitely_always"](3.0))
            assert rows(ranges.counts(by_bucket, regions), "qid", "n") == want
    assert any(n for _, n in rows(ranges.q_definite(points, regions, 3.0), "qid", "n"))


@pytest.mark.parametrize("k,delta,most", [(2, 0.0, 64_000_000), (4, 6.0, 64_000_000), (4, 6.0, 600)])
def test_release_guarantees(spark, k, delta, most):
    rng = np.random.default_rng(k)
    points = path_points(spark, {i: rng.uniform(0, 40, (int(rng.integers(9, 16)), 2)) for i in range(60)})
    r = tube_anonymize(points, k, delta, 4, most=most)
    assert all(x["n"] == 0 for x in verify.verify_release(points, r.published, r.assignment, k, delta, 4).collect())
    assert verify.extent_violations(r.published, r.assignment, delta).count() == 0
    moved = r.published.select("traj_id", "t", F.col("x").alias("px"), F.col("y").alias("py"))
    c = r.trimmed.join(r.assignment.where("cluster_id IS NOT NULL").select("traj_id", "cluster_id"), "traj_id").join(moved, ["traj_id", "t"])
    c = c.join(clustering.centres(c, "cluster_id", "mean"), ["cluster_id", "t"])
    out = F.hypot(F.col("x") - F.col("cx"), F.col("y") - F.col("cy"))
    assert c.where((out <= delta / 2 * (1 - 1e-9)) & ((F.col("x") != F.col("px")) | (F.col("y") != F.col("py")))).count() == 0
    trash = r.assignment.where("role = 'outlier'").count()
    assert trash <= 60 / 10


def test_order_of_rows_does_not_matter(spark):
    rng = np.random.default_rng(3)
    points = path_points(spark, {i: rng.uniform(0, 40, (8, 2)) for i in range(40)})
    a = tube_anonymize(points, 3, 2.0, 1).assignment
    b = tube_anonymize(points.orderBy(F.rand(5)).repartition(7), 3, 2.0, 1).assignment
    assert rows(a, "traj_id", "cluster_id", "role") == rows(b, "traj_id", "cluster_id", "role")


def test_small_classes_are_trash_outside_the_quota(spark):
    points = path_points(spark, {i: [(i, 0)] * 5 for i in range(8)}).unionByName(path_points(spark, {50: [(0, 0)] * 9, 51: [(0, 0)] * 9}))
    r = tube_anonymize(points, 3, 1.0, 4, max_trash=0)
    assert rows(r.assignment.where("cluster_id IS NULL"), "traj_id", "role") == [(50, "small_class"), (51, "small_class")]


def test_sets_cut_to_below_2k(spark):
    rng = np.random.default_rng(5)
    points = path_points(spark, {i: rng.uniform(0, 3, (4, 2)) for i in range(31)})
    r = tube_anonymize(points, 4, 1.0, 1, cap_2k=True)
    sizes = [x["count"] for x in r.assignment.where("cluster_id IS NOT NULL").groupBy("cluster_id").count().collect()]
    assert min(sizes) >= 4 and max(sizes) <= 7


def test_parameters_are_checked(spark):
    points = path_points(spark, {1: [(0, 0)]})
    for k, delta, pi in ((1, 0, 1), (2, -1, 1), (2, 0, 0)):
        with pytest.raises(ValueError):
            tube_anonymize(points, k, delta, pi)


def test_empty_input_gives_an_empty_release(spark):
    points = path_points(spark, {1: [(0, 0)]}).limit(0)
    r = tube_anonymize(points, 2, 1.0, 1)
    assert r.published.count() == 0 and r.assignment.count() == 0


def test_suppression_methods_nest(spark):
    rng = np.random.default_rng(6)
    v = vectors.to_vectors(classes.trim_to_period(path_points(spark, {i: rng.uniform(0, 6, (3, 2)) for i in range(60)}), 1))
    got = {m: {r.traj_id for r in suppress.suppress_only(v, 3, 3.0, m).collect()} for m in ("disk", "exact", "degree")}
    assert got["disk"] <= got["exact"] <= got["degree"] and got["exact"]
    X = {r.traj_id: np.stack([r.xs, r.ys], 1) for r in v.collect()}
    near = lambda a, b: np.hypot(*(X[a] - X[b]).T).max() <= 3.0
    ids = sorted(X)
    cliques = {i for a in ids for b in ids for c in ids if a < b < c and near(a, b) and near(a, c) and near(b, c) for i in (a, b, c)}
    assert got["exact"] == cliques


def test_colocation_needs_no_cell_of_the_same_tick_only(spark):
    v = vectors.to_vectors(classes.trim_to_period(path_points(spark, {1: [(0.95, 0), (0, 0)], 2: [(1.05, 0), (0.5, 0)], 3: [(1.05, 0), (5, 0)]}), 1))
    assert rows(verify.colocated_pairs(v, 1.0, (0, 1)), "a", "b") == [(1, 2)]


def test_grid_generalisation_ends_safe(spark):
    points = path_points(spark, {i: [(i % 7, i % 3), (i % 5, 0)] for i in range(40)})
    g, cells = simple.generalize_grid(points, 4, 0.5)
    assert simple.grid_groups(points, g).where("n < 4").count() == 0 and cells.count() == 80


def test_reports_replay_within_delta_and_are_fewer_for_steady_motion(spark):
    raw = spark.createDataFrame([(1, float(h), 2.0 * h, 0.0) for h in range(50)], "user_id long, h double, x double, y double")
    sent = {m: jobs.report_on_deviation_batch(raw, 3.0, m) for m in ("last", "linear", "kalman")}
    for m, kept in sent.items():
        worst = jobs.replay_errors(raw, kept, 3.0, m).first()["worst"]
        assert worst <= 3.0 + 1e-9
    assert sent["linear"].count() < sent["last"].count()


def test_whole_table_queries_leave_no_id_out(spark, sf):
    from tests.test_kernels import plain_pass
    from tubeanon.queries import QUERIES

    e = sorted((r.vec_id, r.embedding) for r in spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect())
    ids, X = [i for i, _ in e], np.array([[*v[0::2], *v[1::2]] for _, v in e], float)
    got = {r.traj_id: r.cluster_id for r in QUERIES["greedy_one_pass"](spark, sf).collect()}
    assert got == {i: ids[c] if c >= 0 else None for i, c in zip(ids, plain_pass(X, 4, 1.2))}
    assert len(ids) > 60 and QUERIES["greedy_relaxed"](spark, sf).count() == len(ids)
    assert tuple(QUERIES["split_2k"](spark, sf).first()) == (0, len(ids))


def test_a_release_of_nothing_or_of_less_fails_the_check(spark):
    rng = np.random.default_rng(2)
    points = path_points(spark, {i: rng.uniform(0, 40, (9, 2)) for i in range(40)})
    r = tube_anonymize(points, 4, 5.0, 4)
    quota = r.sizes.agg(F.sum("quota")).first()[0]
    found = lambda published, assignment: {x["kind"]: x["n"] for x in verify.verify_release(points, published, assignment, 4, 5.0, 4, quota, r.trimmed).collect()}
    assert not any(found(r.published, r.assignment).values())
    assert found(r.published.limit(0), r.assignment)["kept_point_lost"] > 0
    nothing = r.assignment.withColumn("cluster_id", F.lit(None).cast("long")).withColumn("role", F.lit("outlier"))
    assert found(r.published.limit(0), nothing)["trash_beyond_quota"] == 40 - quota
    assert found(r.published.limit(0), r.assignment.limit(0))["unassigned"] == 40


def test_trash_by_cause_and_cost_counters(spark):
    points = path_points(spark, {i: [(i, 0)] * 9 for i in range(12)}).unionByName(path_points(spark, {90: [(0, 0)] * 2, 91: [(5, 5)]}, first=5))
    r = tube_anonymize(points, 3, 1.0, 4)
    assert rows(classes.lost_to_period(points, 4), "traj_id") == [(90,), (91,)]
    report = {x["role"]: (x["n"], round(x["rate"], 4)) for x in measures.trash_report(r.assignment, 14).collect()}
    assert report["no_period"] == (2, round(2 / 14, 4)) and sum(n for n, _ in report.values()) == 14
    c = measures.cost_report(r.assignment).first()
    assert c["objects"] == 12 and 0 < c["tried"] <= 12 * c["passes"] and 0 < c["rows"] <= 12 * c["passes"]


@pytest.mark.parametrize("spread", ["even", "ties", "skew"])
def test_cells_keep_k_rows_and_the_quota(spark, spread):
    """Cut classes lose no more than their class may, however positions are spread."""
    rng = np.random.default_rng(4)
    at = {
        "even": lambda i: rng.uniform(0, 100, 2), "ties": lambda i: (0.0, 0.0) if i % 20 else rng.uniform(0, 100, 2),
        "skew": lambda i: rng.exponential(1, 2) ** 4,
    }[spread]
    paths = {}
    for i in range(300):
        x, y = at(i)
        paths[i] = [(x + a, y + b) for a, b in rng.uniform(0, 1, (5, 2))]
    points = path_points(spark, paths)
    for most in (10 * 20, 10 * 3):
        r = tube_anonymize(points, 4, 3.0, 4, most=most)
        sizes = {x["cell"]: x["n"] for x in r.assignment.groupBy("cell").agg(F.count("*").alias("n")).collect()}
        assert min(sizes.values()) >= 4 and len(sizes) > 1 and sum(sizes.values()) == 300
        assert r.assignment.where("role = 'small_class'").count() == 0 and r.assignment.where("cluster_id IS NULL").count() <= 30


def test_clustering_by_edits_tolerates_shifts_in_time(spark):
    """Two routes, each run with different starts and lengths: sets never mix them."""
    rng = np.random.default_rng(7)
    paths = {}
    for i in range(16):
        route = [(4.0 * j, 0.0) for j in range(12)] if i % 2 else [(0.0, 4.0 * j) for j in range(12)]
        late = [route[0]] * int(rng.integers(0, 4))
        paths[i] = late + [(x + a, y + b) for (x, y), (a, b) in zip(route, rng.uniform(-0.4, 0.4, (12, 2)))][: 12 - int(rng.integers(0, 2))]
    points = path_points(spark, paths)
    a = clustering.cluster_by_edits(points, 3, 1.0, max_trash=0).collect()
    assert len(a) == 16 and all(r.cluster_id is not None and r.cluster_id % 2 == r.traj_id % 2 for r in a)
    with pytest.raises(ValueError):
        clustering.cluster_by_edits(points, 3, 1.0, most=10)


def test_directory_linkage_by_hand(spark):
    places = spark.createDataFrame([(1, 0.5, 0.5), (2, 5.5, 0.5), (3, 5.6, 0.4), (4, 9.5, 9.5)], "place_id long, x double, y double")
    points = path_points(spark, {1: [(0.2, 0.2), (0.4, 0.9)], 2: [(5.1, 0.1)], 5: [(9.1, 9.9)], 6: [(50, 50)]})
    assert tuple(simple.linkage_to_directory(points, places, 1.0).first()) == (2, 1, 4)


def events_at(spark, rows_):
    return spark.createDataFrame(rows_, "event_id long, hour double, user_id long, value double").select(
        "event_id", F.timestamp_seconds(F.lit(1704067200.0) + F.col("hour") * 3600).cast("timestamp_ntz").alias("ts"), "user_id",
        F.lit("move").alias("event_type"), "value", F.lit('{"k": 3}').alias("props"),
    )


def test_periodic_release_goes_on_after_a_stop(spark, tmp_path):
    """A stream that is stopped and started again, and a batch that runs twice, publish each window once."""
    rng = np.random.default_rng(9)
    parts, n = [], 0
    for part in range(4):
        hours = np.sort(rng.uniform(0, 24, 80))
        hours[:6] *= part > 0  # everybody is there from the start
        at = [(n + i, part * 24 + float(h), i % 6, float(rng.uniform(0, 5))) for i, h in enumerate(hours)]
        parts.append(at)
        n += len(at)
    folder, base = f"file://{tmp_path}/in", f"file://{tmp_path}/base"
    stream = lambda: spark.readStream.schema(jobs.EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{folder}/*").withColumn("ts", F.col("ts").cast("timestamp"))
    for i in (0, 1):
        events_at(spark, parts[i]).coalesce(1).write.parquet(f"{folder}/{i}")
    first = jobs.periodic_release(stream(), 3, 2.0, 24, base).collect()
    for i in (2, 3):
        events_at(spark, parts[i]).coalesce(1).write.parquet(f"{folder}/{i}")
    again = jobs.periodic_release(stream(), 3, 2.0, 24, base).collect()
    once = jobs.periodic_release(stream(), 3, 2.0, 24).collect()
    assert {r.window_lo for r in first} == {0} and {r.window_lo for r in again} == {0, 24, 48}
    assert sorted(map(tuple, again)) == sorted(map(tuple, once)) and len({(r.window_lo, r.traj_id, r.t) for r in again}) == len(again)
    base = f"file://{tmp_path}/late"
    got = jobs.late_rows(stream(), 1.0, base).collect()
    events_at(spark, [(9999, 3.0, 1, 1.0)]).coalesce(1).write.parquet(f"{folder}/4")
    more = jobs.late_rows(stream(), 1.0, base).collect()
    assert [r.event_id for r in more if r not in got] == [9999] and len(more) == len(got) + 1


def test_grid_of_runs_gives_what_single_runs_give(spark):
    """All runs together: the same measures as one release after the other."""
    from tubeanon.plans import workloads as W

    rng = np.random.default_rng(10)
    points = path_points(spark, {i: rng.uniform(0, 40, (9, 2)).cumsum(0) for i in range(30)})
    got = {(k, share, m): v for _, k, share, m, v in W.sweep(points, 4, (2, 4), (0.0, 0.1))}
    errors = {(k, share, m): v for _, k, share, m, v in W.range_error(points, 4, (2, 4), (0.0, 0.1), 50, 0.1, 0.9)}
    diag, total = W.half_diagonal(points), 30
    regions = ranges.make_regions(points, 50, 0.1, 0.9, 2, 8)
    for k in (2, 4):
        for share in (0.0, 0.1):
            r = tube_anonymize(points, k, share * diag, 4)
            for m, v in W.quality(points, r, total).items():
                assert got[k, share, m] == pytest.approx(v, rel=1e-9), (k, share, m)
            for m, q in (("possibly_sometime_error", ranges.q_possible), ("definitely_always_error", ranges.q_definite)):
                want = measures.range_distortion(q(points, regions, share * diag), q(r.published, regions, share * diag)).first()["avg_err"]
                assert errors[k, share, m] == pytest.approx(want, abs=1e-12)


def test_one_clustering_serves_all_deltas(spark, monkeypatch):
    """A sweep stores nothing published, and without losses it doesn't look at moves."""
    from tubeanon.plans import workloads as W

    points, stored, calls = path_points(spark, {i: [(i % 5 + 0.1 * t, i // 5) for t in range(9)] for i in range(20)}), [], []
    was, method = W.store, W.tube_anonymize
    monkeypatch.setattr(W, "store", lambda df, name: stored.append(name) or was(df, name))
    monkeypatch.setattr(W, "tube_anonymize", lambda *a, **m: calls.append(a[1]) or method(*a, **m))
    got = W.sweep(points, 4, (2,), (0.0, 0.1, 0.5), losses=False)
    assert {m for _, _, _, m, _ in got} == {"discernibility", "trash_rate"} and len(got) == 6
    assert stored == ["points"] and calls == [2]
