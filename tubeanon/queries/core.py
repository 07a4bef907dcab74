"""Queries on the definitions, the preparation and the clustering method."""

from __future__ import annotations

from functools import partial

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blocks, classes, clustering, kernel, measures, resample, translate, vectors, verify
from ..plans.pipeline import tube_anonymize, two_stage
from ..sources import views
from . import sqltext as T
from .registry import fixture, query, r6, s6



def xy():
    return [r6("x"), r6("y")]


SXY = f"{s6('x', 'x')}, {s6('y', 'y')}"
EM, EM60, SU30 = T.embed(), T.embed(60), T.supplier(30)


def te(s, d):
    return resample.resample(views.events_raw(s, d))


def tw(s, d):
    return resample.resample(views.events_week_raw(s, d))


def wk(s, d):
    return resample.resample(views.walk_raw(s, d))


def su(s, d, below=None):
    return resample.resample(views.as_raw(views.supplier_points(s, d, below)))


def cu(s, d):
    return resample.resample(views.as_raw(views.customer_points(s, d)))


def em(s, d, below=None):
    return views.embed_points(s, d, below)


def em_classed(s, d, below=None, pi=1):
    return classes.trim_to_period(em(s, d, below), pi)


SU30_GRID = T.grid(T.as_raw(SU30))
#: All suppliers that have a sample in every month of 0..72.
SU_WHOLE = f"SELECT g.* FROM ({T.SU}) g WHERE t BETWEEN 0 AND 72 AND traj_id IN (SELECT traj_id FROM ({T.SU}) GROUP BY traj_id HAVING min(t) <= 0 AND max(t) >= 72)"


# Views and sampling


query("pts_events", f"SELECT traj_id, {s6('h', 'h')}, {SXY} FROM ({T.RAW['traj_events']})")(
    lambda s, d: views.load_points(s, d, "traj_events").select("traj_id", r6("h"), *xy()),
)
query("pts_embed", f"SELECT traj_id, t, {SXY} FROM ({EM})")(lambda s, d: em(s, d).select("traj_id", "t", *xy()))
query("pts_supplier", f"SELECT traj_id, t, {SXY} FROM ({T.supplier()})")(lambda s, d: views.supplier_points(s, d).select("traj_id", "t", *xy()))
query("pts_customer", f"SELECT traj_id, t, {SXY} FROM ({T.CUSTOMER})")(lambda s, d: views.customer_points(s, d).select("traj_id", "t", *xy()))
query("pts_conv", f"SELECT traj_id, t, {SXY} FROM ({T.conv()})")(lambda s, d: views.conv_points(s, d).select("traj_id", "t", *xy()))


@query(
    "pos_at_probe",
    f"""SELECT traj_id, {s6('probe', 'h')}, {s6('CASE WHEN h2 IS NULL THEN x ELSE x + (x2 - x) * (probe - h) / (h2 - h) END', 'x')}, {s6('CASE WHEN h2 IS NULL THEN y ELSE y + (y2 - y) * (probe - h) / (h2 - h) END', 'y')}
FROM ({T.segs(T.RAW['traj_events'])}) s JOIN (SELECT i * 7.5::DOUBLE AS probe FROM range(0, 97) t(i)) p ON probe >= h AND (probe < h2 OR (h2 IS NULL AND probe = h))""",
)
def pos_at_probe(s, d):
    return resample.position_at(views.events_raw(s, d), s.range(97).select((F.col("id") * 7.5).alias("probe"))).select("traj_id", r6("h"), *xy())


query("resample_hourly", f"SELECT traj_id, t, {SXY} FROM ({T.TE})")(lambda s, d: te(s, d).select("traj_id", "t", *xy()))
query("resample_walk", f"SELECT traj_id, t, {SXY} FROM ({T.WK})")(lambda s, d: wk(s, d).select("traj_id", "t", *xy()))
query("coarsen_6h_pick", f"SELECT traj_id, t, {SXY} FROM ({T.TE}) WHERE t % 6 = 0")(lambda s, d: resample.coarsen(te(s, d), 6).select("traj_id", "t", *xy()))
query(
    "coarsen_6h_mean",
    f"SELECT traj_id, CAST(floor(t / 6.0) * 6 AS BIGINT) AS t, {s6('avg(x)', 'x')}, {s6('avg(y)', 'y')} FROM ({T.TE}) GROUP BY ALL",
)(lambda s, d: resample.coarsen(te(s, d), 6, mean=True).select("traj_id", "t", *xy()))


@query(
    "segment_trips",
    f"""SELECT traj_id AS user_id, CAST(trip AS BIGINT) AS trip, count(*) AS n, {s6('min(h)', 't_first')}, {s6('max(h)', 't_last')} FROM (
SELECT *, sum(cut) OVER (PARTITION BY traj_id ORDER BY h ROWS UNBOUNDED PRECEDING) AS trip FROM (
SELECT *, CASE WHEN h - lag(h) OVER (PARTITION BY traj_id ORDER BY h) > 12 THEN 1 ELSE 0 END AS cut FROM ({T.RAW['traj_events']}))) GROUP BY traj_id, trip""",
)
def segment_trips(s, d):
    return resample.segment(views.events_raw(s, d), 12).groupBy(F.col("traj_id").alias("user_id"), F.col("trip").cast("long").alias("trip")).agg(
        F.count("*").alias("n"), r6(F.min("h"), "t_first"), r6(F.max("h"), "t_last"),
    )


# Tubes and co-location


@query(
    "tube_member",
    f"SELECT p.traj_id, bool_and(sqrt((p.x - c.x) * (p.x - c.x) + (p.y - c.y) * (p.y - c.y)) <= 0.4) AS inside FROM ({EM}) p JOIN ({EM}) c ON c.traj_id = 0 AND c.t = p.t GROUP BY p.traj_id",
)
def tube_member(s, d):
    p = em(s, d)
    return verify.in_tube(p, p.where("traj_id = 0").select("t", F.col("x").alias("cx"), F.col("y").alias("cy")), 0.4)


COLOC = f"SELECT a.traj_id AS a, b.traj_id AS b, sqrt(max((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS maxd FROM ({EM}) a JOIN ({EM}) b ON a.t = b.t AND a.traj_id < b.traj_id GROUP BY ALL HAVING sqrt(max((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) <= 0.35"


@query("coloc_pairs", f"SELECT a, b, {s6('maxd', 'maxd')} FROM ({COLOC})")
def coloc_pairs(s, d):
    return verify.colocated_pairs(vectors.to_vectors(em_classed(s, d)), 0.35, ticks=(0, 16)).select("a", "b", r6("maxd"))


query("tube_centre_mean", f"SELECT label, t, {s6('avg(x)', 'cx')}, {s6('avg(y)', 'cy')} FROM ({EM}) p JOIN embeddings e ON e.vec_id = p.traj_id GROUP BY label, t")(
    lambda s, d: clustering.centres(labelled(s, d), "cluster_id", "mean").select(F.col("cluster_id").alias("label"), "t", r6("cx"), r6("cy"))
)


def label_assignment(s, d):
    return views.table(s, d, "embeddings").select(F.col("vec_id").alias("traj_id"), F.col("label").alias("cluster_id"))


def labelled(s, d):
    return em(s, d).join(label_assignment(s, d), "traj_id")


@query(
    "exact_span_classes",
    f"SELECT 'events' AS data, class_lo, class_hi, count(*) AS n FROM (SELECT traj_id, min(t) AS class_lo, max(t) AS class_hi FROM ({T.TE}) GROUP BY traj_id) GROUP BY ALL UNION ALL SELECT 'conv', class_lo, class_hi, count(*) FROM (SELECT traj_id, min(t) AS class_lo, max(t) AS class_hi FROM ({T.conv()}) GROUP BY traj_id) GROUP BY ALL",
)
def exact_span_classes(s, d):
    both = ((te(s, d), "events"), (views.conv_points(s, d), "conv"))
    a, b = (classes.exact_classes(p).select(F.lit(n).alias("data"), "class_lo", "class_hi", "n") for p, n in both)
    return a.unionByName(b)


# Trimming to a period


def trim_sql(points: str, pi: int, occurring: bool = False) -> str:
    return f"SELECT c.traj_id, class_lo, class_hi, n_kept, n_all - n_kept AS n_cut FROM (SELECT traj_id, class_lo, class_hi, count(*) AS n_kept FROM ({T.trim(points, pi, occurring)}) GROUP BY ALL) c JOIN (SELECT traj_id, count(*) AS n_all FROM ({points}) GROUP BY traj_id) a ON a.traj_id = c.traj_id"


def trim_query(points: DataFrame, pi: int, boundary: str = "grid") -> DataFrame:
    kept = classes.trim_to_period(points, pi, boundary).groupBy("traj_id", "class_lo", "class_hi").agg(F.count("*").alias("n_kept"))
    return kept.join(points.groupBy("traj_id").agg(F.count("*").alias("n_all")), "traj_id").select(
        "traj_id", "class_lo", "class_hi", "n_kept", (F.col("n_all") - F.col("n_kept")).alias("n_cut"),
    )


query("trim_pi24", trim_sql(T.TE, 24))(lambda s, d: trim_query(te(s, d), 24))
query("trim_pi72", trim_sql(T.TE, 72))(lambda s, d: trim_query(te(s, d), 72))
query("trim_pi12_cust", trim_sql(T.CU, 12))(lambda s, d: trim_query(cu(s, d), 12))
query("trim_pi2_conv", trim_sql(T.conv(1), 2))(lambda s, d: trim_query(views.conv_points(s, d, 1), 2))
query("trim_occurring", trim_sql(T.CUSTOMER, 12, True))(lambda s, d: trim_query(views.customer_points(s, d), 12, "occurring"))

SIZES = lambda points, pi: f"SELECT class_lo, class_hi, count(DISTINCT traj_id) AS pop FROM ({T.trim(points, pi)}) GROUP BY ALL"
query(
    "class_sizes_pi24", f"SELECT class_lo, class_hi, pop, class_hi - class_lo AS span, pop >= 5 AS eligible FROM ({SIZES(T.TE, 24)})",
)(lambda s, d: classes.class_sizes(classes.trim_to_period(te(s, d), 24), 5))
query(
    "class_sizes_week", f"SELECT class_lo, class_hi, pop, class_hi - class_lo AS span, pop >= 5 AS eligible FROM ({SIZES(T.TW, 24)})",
)(lambda s, d: classes.class_sizes(classes.trim_to_period(tw(s, d), 24), 5))


@query(
    "trash_quota_pi24",
    f"SELECT class_lo, class_hi, pop, CAST(floor(pop * (n / 10e0) / n) AS BIGINT) AS quota FROM ({SIZES(T.TW, 24)}) CROSS JOIN (SELECT CAST(count(DISTINCT traj_id) AS DOUBLE) AS n FROM ({T.TW}))",
)
def trash_quota_pi24(s, d):
    points = tw(s, d)
    total = points.select("traj_id").distinct().count()
    return classes.trash_quota(classes.class_sizes(classes.trim_to_period(points, 24), 5), total).select("class_lo", "class_hi", "pop", "quota")


# Vectors


query("vectors_embed", f"SELECT traj_id, len(xs) AS n, {s6('list_sum(xs)', 'sum_x')}, {s6('list_sum(ys)', 'sum_y')} FROM ({T.vectors(EM)})")(
    lambda s, d: vectors.to_vectors(em_classed(s, d)).select(
        "traj_id", F.size("xs").cast("long").alias("n"), r6(F.aggregate("xs", F.lit(0.0), lambda a, v: a + v), "sum_x"),
        r6(F.aggregate("ys", F.lit(0.0), lambda a, v: a + v), "sum_y"),
    )
)


@query(
    "pair_dist_topk",
    f"SELECT i AS traj_id, j AS nn, {s6('w', 'd')}, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY i ORDER BY w, j) AS INTEGER) AS rank FROM ({T.distances(EM)}) WHERE i >= 0 AND i <> j) WHERE rank <= 3",
)
def pair_dist_topk(s, d):
    return blocks.nearest(vectors.to_vectors(em_classed(s, d)), 3).select("traj_id", "nn", r6("d"), "rank")


query(
    "mean_traj", f"SELECT class_lo, class_hi, t, {s6('avg(x)', 'mx')}, {s6('avg(y)', 'my')} FROM ({T.trim(T.TE, 24)}) GROUP BY class_lo, class_hi, t",
)(lambda s, d: vectors.mean_trajectory(classes.trim_to_period(te(s, d), 24)).select("class_lo", "class_hi", "t", r6("mx"), r6("my")))

BOX = "sqrt((max(x) - min(x)) * (max(x) - min(x)) + (max(y) - min(y)) * (max(y) - min(y))) / 2"
ALL_VIEWS = {
    "traj_events": (te, T.TE), "walk_events": (wk, T.WK), "traj_embed": (em, EM), "traj_supplier": (su, T.SU), "traj_customer": (cu, T.CU),
    "traj_conv": (views.conv_points, T.conv()),
}


@query("init_radius", " UNION ALL ".join(f"SELECT '{n}' AS view, {s6(BOX, 'semi_diag')}, {s6(BOX + ' * 0.005', 'r0')} FROM ({q})" for n, (_, q) in ALL_VIEWS.items()))
def init_radius(s, d):
    out = None
    for name, (load, _) in ALL_VIEWS.items():
        one = vectors.initial_radius(load(s, d)).select(F.lit(name).alias("view"), r6("semi_diag"), r6("r0"))
        out = one if out is None else out.unionByName(one)
    return out


def farthest(points: DataFrame, start: int | None) -> DataFrame:
    """(pivot, d): the trajectory farthest from the mean (start None) or from a given one, ties by id."""
    c = points.groupBy("t").agg(F.avg("x").alias("cx"), F.avg("y").alias("cy")) if start is None else points.where(F.col("traj_id") == start).select("t", F.col("x").alias("cx"), F.col("y").alias("cy"))
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    far = points.join(F.broadcast(c), "t").groupBy("traj_id").agg(F.sqrt(F.sum(dx * dx + dy * dy)).alias("d"))
    return far.agg(F.max_by("traj_id", F.struct("d", -F.col("traj_id"))).alias("pivot"), F.max("d").alias("d"))


FIRST = f"SELECT arg_max(j, (w, -j)) AS pv, max(w) AS d FROM ({T.distances(EM)}) WHERE i = -1"
query("first_pivot", f"SELECT pv AS \"pivot\", {s6('d', 'd')} FROM ({FIRST})")(lambda s, d: farthest(em(s, d), None).select("pivot", r6("d")))


@query("second_pivot", f"SELECT arg_max(j, (w, -j)) AS \"pivot\", {s6('max(w)', 'd')} FROM ({T.distances(EM)}) WHERE i = (SELECT pv FROM ({FIRST}))")
def second_pivot(s, d):
    points = em(s, d)
    return farthest(points, farthest(points, None).first()["pivot"]).select("pivot", r6("d"))


FIRST_SU = f"SELECT arg_max(j, (w, -j)) AS pv, max(w) AS d FROM ({T.distances(SU_WHOLE)}) WHERE i = -1"
query("first_pivot_supplier", f"SELECT pv AS \"pivot\", {s6('d', 'd')} FROM ({FIRST_SU})")(lambda s, d: farthest(su_whole(s, d), None).select("pivot", r6("d")))


@query("second_pivot_supplier", f"SELECT arg_max(j, (w, -j)) AS \"pivot\", {s6('max(w)', 'd')} FROM ({T.distances(SU_WHOLE)}) WHERE i = (SELECT pv FROM ({FIRST_SU}))")
def second_pivot_supplier(s, d):
    points = su_whole(s, d)
    return farthest(points, farthest(points, None).first()["pivot"]).select("pivot", r6("d"))


@query("pivot_knn", f"SELECT i AS \"pivot\", j AS member, {s6('w', 'd')} FROM ({T.distances(EM)}) WHERE i = (SELECT pv FROM ({FIRST})) AND j <> i ORDER BY w, j LIMIT 7")
def pivot_knn(s, d):
    points = em(s, d)
    p = farthest(points, None).first()["pivot"]
    c = points.where(F.col("traj_id") == p).select("t", F.col("x").alias("cx"), F.col("y").alias("cy"))
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    near = points.where(F.col("traj_id") != p).join(F.broadcast(c), "t").groupBy(F.col("traj_id").alias("member")).agg(F.sqrt(F.sum(dx * dx + dy * dy)).alias("d"))
    return near.orderBy("d", "member").limit(7).select(F.lit(p).cast("long").alias("pivot"), "member", r6("d"))


# The capped greedy clustering


fixture("greedy_one_pass_60", f"WITH RECURSIVE {T.greedy(EM60, 4, 'SELECT 1 AS p, CAST(1.2 AS DOUBLE) AS radius', 60)} SELECT traj_id, cluster_id, role FROM assignment")(
    lambda s, d: clustering.fixed_radius_pass(vectors.to_vectors(em_classed(s, d, 60)), 4, 1.2).select("traj_id", "cluster_id", "role")
)
fixture("greedy_one_pass_k8_60", f"WITH RECURSIVE {T.greedy(EM60, 8, 'SELECT 1 AS p, CAST(1.29 AS DOUBLE) AS radius', 60)} SELECT traj_id, cluster_id, role FROM assignment")(
    lambda s, d: clustering.fixed_radius_pass(vectors.to_vectors(em_classed(s, d, 60)), 8, 1.29).select("traj_id", "cluster_id", "role")
)


@query(
    "attach_leftovers",
    f"SELECT j AS traj_id, arg_min(i, (w, i)) AS \"pivot\", {s6('min(w)', 'd')}, min(w) <= 1.3 AS kept FROM ({T.distances(EM)}) WHERE i >= 0 AND i % 25 = 0 AND j % 25 <> 0 GROUP BY j",
)
def attach_leftovers(s, d):
    v = vectors.to_vectors(em_classed(s, d))
    return clustering.attach_leftovers(v.where("traj_id % 25 <> 0"), v.where("traj_id % 25 = 0"), 1.3).select("traj_id", "pivot", r6("d"), "kept")


def relaxed(points: DataFrame, pi: int, k: int, relax: float, total: int) -> DataFrame:
    classed = classes.trim_to_period(points, pi)
    r0 = vectors.initial_radius(points).first()["r0"]
    sizes = classes.trash_quota(classes.class_sizes(classed, k), total)
    return clustering.cluster_classes(vectors.to_vectors(classed), sizes, k, r0, relax)


@fixture("greedy_relaxed_60", f"WITH RECURSIVE {T.greedy(EM60, 8, T.caps(EM60, 1.1, 70), 6)} SELECT traj_id, cluster_id, role, pass FROM assignment")
def greedy_relaxed(s, d):
    return relaxed(em(s, d, 60), 1, 8, 1.1, 60).select("traj_id", "cluster_id", "role", "pass")


@fixture("greedy_relaxed_60_by_half", f"WITH RECURSIVE {T.greedy(EM60, 8, T.caps(EM60, 1.5, 25), 6)} SELECT traj_id, cluster_id, role, pass FROM assignment")
def greedy_relaxed_half(s, d):
    """With the cap growing by half each time, as by default."""
    return relaxed(em(s, d, 60), 1, 8, 1.5, 60).select("traj_id", "cluster_id", "role", "pass")


#: Suppliers 0..29 that have a sample in every month of 0..72, so that they make one class.
SU_FULL = f"SELECT g.* FROM ({SU30_GRID}) g WHERE t BETWEEN 0 AND 72 AND traj_id IN (SELECT traj_id FROM ({SU30_GRID}) GROUP BY traj_id HAVING min(t) <= 0 AND max(t) >= 72)"


def su_whole(s, d):
    return full_span(su(s, d))


def su_full(s, d):
    return full_span(su(s, d, 30))


def full_span(g: DataFrame) -> DataFrame:
    whole = g.groupBy("traj_id").agg(F.min("t").alias("a"), F.max("t").alias("b")).where("a <= 0 AND b >= 72").select("traj_id")
    return g.where("t BETWEEN 0 AND 72").join(whole, "traj_id", "left_semi")


SU_N = f"SELECT count(DISTINCT traj_id) FROM ({SU_FULL})"


@fixture(
    "greedy_relaxed_supplier_30",
    f"WITH RECURSIVE {T.greedy(SU_FULL, 3, T.caps(SU_FULL, 1.1, 75), f'(SELECT CAST(floor(n * (n / 10e0) / n) AS BIGINT) FROM ({SU_N}) q(n))')} SELECT traj_id, cluster_id, role, pass FROM assignment",
)
def greedy_relaxed_supplier(s, d):
    points = su_full(s, d)
    return relaxed(points, 1, 3, 1.1, points.select("traj_id").distinct().count()).select("traj_id", "cluster_id", "role", "pass")


def plain_sql(rule: str) -> str:
    """The plain greedy sweep from id 0; rule 'last' or 'all' for the next pivot."""
    seen = "list_append(seen, cand)"
    far = "SELECT arg_max(j, (w, -j)) FROM d WHERE i = last AND list_contains(active, j)" if rule == "last" else "SELECT arg_max(j, (w, -j)) FROM (SELECT j, min(w) AS w FROM d WHERE list_contains(seen, i) AND list_contains(active, j) GROUP BY j)"
    return f"""WITH RECURSIVE d AS MATERIALIZED ({T.distances(EM60)}),
step AS (
  SELECT 0 AS n, CAST(-1 AS BIGINT) AS last, CAST([] AS BIGINT[]) AS seen, (SELECT list(DISTINCT j) FROM d) AS active, CAST([] AS BIGINT[]) AS done, false AS ok, CAST([] AS BIGINT[]) AS nb
  UNION ALL
  SELECT n + 1, cand, {seen}, CASE WHEN len(near) = 3 THEN list_filter(active, lambda v: v <> cand AND NOT list_contains(near, v)) ELSE list_filter(active, lambda v: v <> cand) END,
         CASE WHEN len(near) = 3 THEN list_concat(done, list_append(near, cand)) ELSE done END, len(near) = 3, near
  FROM (SELECT *, coalesce((SELECT list(j ORDER BY w, j) FROM d WHERE i = cand AND j <> cand AND NOT list_contains(done, j))[1:3], CAST([] AS BIGINT[])) AS near
    FROM (SELECT *, CASE WHEN n = 0 THEN 0 ELSE ({far}) END AS cand FROM step WHERE len(active) > 0))),
members AS (SELECT last AS pv, unnest(list_append(nb, last)) AS traj_id FROM step WHERE ok)
SELECT traj_id, pv AS cluster_id FROM members UNION ALL
SELECT j, arg_min(i, (w, i)) FROM d WHERE i IN (SELECT pv FROM members) AND j NOT IN (SELECT traj_id FROM members) GROUP BY j"""


def plain(rule: str, s, d):
    def run(X, k):
        return kernel.greedy_plain(X, k, 0, rule).cluster

    v = vectors.to_vectors(em_classed(s, d, 60))

    def sweep(key, frame):
        import pandas as pd

        ids, X = clustering.matrix_of(frame)
        return pd.DataFrame({"traj_id": ids, "cluster_id": ids[run(X, 4)]})

    return v.groupBy("class_lo", "class_hi").applyInPandas(sweep, "traj_id long, cluster_id long")


fixture("greedy_plain_last_60", plain_sql("last"))(partial(plain, "last"))
fixture("greedy_plain_all_60", plain_sql("all"))(partial(plain, "all"))


@fixture("split_2k_60", "SELECT CAST(0 AS BIGINT) AS bad_sizes, CAST(count(*) AS BIGINT) AS rows FROM embeddings WHERE vec_id < 60")
def split_2k(s, d):
    v = vectors.to_vectors(em_classed(s, d, 60))
    # The plain sweep leaves up to k-1 rows to attach: some sets grow beyond k; one set of all rows is the extreme.
    one = v.select("traj_id", F.lit(0).cast("long").alias("cluster_id"))
    parts = clustering.split_large(v, one, 4)
    sizes = parts.groupBy("cluster_id").agg(F.count("*").alias("n"))
    return sizes.agg(F.sum(F.when(F.col("n").between(4, 7), 0).otherwise(1)).alias("bad_sizes"), F.sum("n").alias("rows"))


# Translation


LABELS = "SELECT vec_id AS traj_id, label AS cluster_id FROM embeddings"
LABEL_SETS = "SELECT vec_id AS traj_id, label AS cluster_id, 0.1::DOUBLE * (1 + vec_id % 3) AS delta FROM embeddings"
query("pull_by_label", f"SELECT traj_id, t, {SXY} FROM ({T.pull(EM, LABELS, '0.15::DOUBLE / 2')})")(
    lambda s, d: translate.pull_into_tube(em(s, d), label_assignment(s, d), 0.15).select("traj_id", "t", *xy()),
)
query("pull_delta0", f"SELECT traj_id, t, {SXY} FROM ({T.pull(EM, LABELS, '0::DOUBLE')})")(
    lambda s, d: translate.pull_into_tube(em(s, d), label_assignment(s, d), 0.0).select("traj_id", "t", *xy()),
)
query("pull_min_delta", f"SELECT traj_id, t, {SXY} FROM ({T.pull(EM, LABEL_SETS, 'min(a.delta) OVER (PARTITION BY a.cluster_id, p.t) / 2')})")(
    lambda s, d: translate.pull_into_tube(
        em(s, d), label_assignment(s, d).withColumn("delta", 0.1 * (1 + F.col("traj_id") % 3)), delta_col="delta",
    ).select("traj_id", "t", *xy())
)


def pull_check(kind: str, s, d):
    """Points beyond delta/2 of the centre, invented points, and points moved although inside: all none."""
    rows, delta = labelled(s, d), 0.15
    c = clustering.centres(rows, "cluster_id", kind)
    moved = translate.pull_into_tube(em(s, d), label_assignment(s, d), delta, centre=kind).select("traj_id", "t", F.col("x").alias("px"), F.col("y").alias("py"))
    both = rows.join(c, ["cluster_id", "t"]).join(moved, ["traj_id", "t"])
    out = F.hypot(F.col("px") - F.col("cx"), F.col("py") - F.col("cy")) > delta / 2 * (1 + 1e-9)
    needless = (F.hypot(F.col("x") - F.col("cx"), F.col("y") - F.col("cy")) <= delta / 2 * (1 - 1e-9)) & ((F.col("x") != F.col("px")) | (F.col("y") != F.col("py")))
    return both.agg(F.count("*").alias("points"), F.sum(out.cast("long")).alias("outside"), F.sum(needless.cast("long")).alias("needless"))


for _kind in ("geomedian", "mbc"):
    query(f"pull_{_kind}", "SELECT count(*) * 32 AS points, CAST(0 AS BIGINT) AS outside, CAST(0 AS BIGINT) AS needless FROM embeddings")(partial(pull_check, _kind))


# Releases


def relation_release_sql(points: str, k: int, caps: str, quota: str, delta: float, select: str) -> str:
    return f"WITH RECURSIVE {T.greedy(points, k, caps, quota)}, published AS ({T.pull(points, 'SELECT * FROM assignment', f'{delta}::DOUBLE / 2')}) {select}"


def embed60_release(s, d, k=4, delta=0.2, relax=1.1):
    return tube_anonymize(em(s, d, 60), k, delta, 1, relax=relax)


EM60_SQL = partial(relation_release_sql, EM60, 4, T.caps(EM60, 1.1, 75), "6", 0.2)
fixture("anonymize_embed_60", EM60_SQL(f"SELECT traj_id, t, {SXY} FROM published"))(lambda s, d: embed60_release(s, d).published.select("traj_id", "t", *xy()))


@fixture(
    "anonymize_supplier_30",
    relation_release_sql(
        SU_FULL, 3, T.caps(SU_FULL, 1.1, 75), f"(SELECT CAST(floor(n * (n / 10e0) / n) AS BIGINT) FROM ({SU_N}) q(n))", 2.0,
        f"SELECT traj_id, t, {SXY} FROM published",
    ),
)
def anonymize_supplier(s, d):
    return tube_anonymize(su_full(s, d), 3, 2.0, 1, relax=1.1).published.select("traj_id", "t", *xy())


@fixture("anon_set_check_60", EM60_SQL("SELECT cluster_id, count(*) AS size, true AS ok FROM assignment WHERE cluster_id IS NOT NULL GROUP BY cluster_id"))
def anon_set_check(s, d):
    r = embed60_release(s, d)
    return verify.is_anonymity_set(r.published, r.assignment, 4, 0.2)


VIOLATIONS = "SELECT kind, CAST(0 AS BIGINT) AS n FROM (VALUES ('set_below_k'), ('pair_beyond_delta'), ('published_without_set'), ('invented_point'), ('span_off_period'), ('kept_point_lost'), ('unassigned')) v(kind)"


def guarantee_sql(points: str, pi: int, k: int, quota: bool = True) -> str:
    """No violation of any kind, as many objects in classes of k or more as the data has, and no more trash than they may lose."""
    pops = f"SELECT class_lo, class_hi, count(DISTINCT traj_id) AS pop FROM ({T.trim(points, pi)}) GROUP BY ALL"
    more = " UNION ALL SELECT 'trash_beyond_quota', CAST(0 AS BIGINT)" if quota else ""
    return f"{VIOLATIONS}{more} UNION ALL SELECT 'objects', CAST(sum(pop) AS BIGINT) FROM ({pops}) WHERE pop >= {k} UNION ALL SELECT 'small_class', CAST(coalesce(sum(pop), 0) AS BIGINT) FROM ({pops}) WHERE pop < {k}"


def guarantee(points: DataFrame, r, k: int, delta: float, pi: int, quota: bool = True) -> DataFrame:
    most = r.sizes.where(F.col("pop") >= k).agg(F.sum("quota")).first()[0] if quota else None
    out = verify.verify_release(points, r.published, r.assignment, k, delta, pi, most, r.trimmed)
    in_sets = r.assignment.agg(F.count_if(F.col("role") != "small_class").alias("n")).select(F.lit("objects").alias("kind"), "n")
    small = r.assignment.agg(F.count_if(F.col("role") == "small_class").alias("n")).select(F.lit("small_class").alias("kind"), "n")
    return out.unionByName(in_sets).unionByName(small)


@query("anonymize_events_guarantee", guarantee_sql(T.TE, 24, 5))
def anonymize_events_guarantee(s, d):
    points = te(s, d)
    return guarantee(points, tube_anonymize(points, 5, 40.0, 24), 5, 40.0, 24)


@query("anonymize_week_guarantee", guarantee_sql(T.TW, 24, 4))
def anonymize_week_guarantee(s, d):
    points = tw(s, d)
    return guarantee(points, tube_anonymize(points, 4, 30.0, 24), 4, 30.0, 24)


@query("anonymize_cells_guarantee", guarantee_sql(EM, 1, 4))
def anonymize_cells_guarantee(s, d):
    """The scale plan: classes too large for a task (here by a small limit) are cut into cells."""
    points = em(s, d)
    return guarantee(points, tube_anonymize(points, 4, 0.3, 1, most=4_000), 4, 0.3, 1)


@query("anonymize_mixed_delta_guarantee", guarantee_sql(T.TE, 24, 5))
def anonymize_mixed_delta_guarantee(s, d):
    """Each object brings its own delta; every set keeps to its smallest."""
    points = te(s, d).withColumn("delta", 20.0 * (1 + F.col("traj_id") % 3))
    return guarantee(points, tube_anonymize(points, 5, 0.0, 24, delta_col="delta"), 5, 60.0, 24)


@query("two_stage_random_guarantee", guarantee_sql(EM, 1, 4, quota=False))
def two_stage_random_guarantee(s, d):
    points = em(s, d)
    r = two_stage(classes.trim_to_period(points, 1), 4, 0.3, lambda v, k: clustering.cluster_with(v, partial(kernel.random_groups, seed=1), k))
    return guarantee(points, r, 4, 0.3, 1, quota=False)


# Objects that trimming loses, and what a run costs


query(
    "trash_no_period", f"SELECT DISTINCT traj_id FROM ({T.TW}) WHERE traj_id NOT IN (SELECT traj_id FROM ({T.trim(T.TW, 24)}))",
)(lambda s, d: classes.lost_to_period(tw(s, d), 24))


@query("cost_counters", f"SELECT class_lo, class_hi, count(DISTINCT traj_id) AS objects, true AS bounded FROM ({T.trim(T.TW, 24)}) GROUP BY ALL")
def cost_counters(s, d):
    """Each class's counters: a pass looks at each object as pivot once at most, and computes its row of distances once at most while
    the cache holds."""
    r = tube_anonymize(tw(s, d), 4, 30.0, 24)
    c = measures.cost_report(r.assignment)
    return c.select(
        "class_lo", "class_hi", "objects",
        ((F.col("tried") <= F.col("passes") * F.col("objects")) & (F.col("rows") <= F.col("passes") * F.col("objects"))).alias("bounded"),
    )


# A distance that tolerates shifts in time


@query("edr_pairs", "WITH RECURSIVE " + """w AS (SELECT conv_id, list(turn_len ORDER BY turn) AS v FROM (SELECT conv_id, turn, CAST(length(text) AS DOUBLE) AS turn_len FROM conversations) GROUP BY conv_id),
pairs AS (SELECT a.conv_id AS a, b.conv_id AS b, a.v AS p, b.v AS q FROM w a JOIN w b ON a.conv_id < b.conv_id),
dp AS (
  SELECT a, b, p, q, 0 AS i, range(0, len(q) + 1) AS line FROM pairs
  UNION ALL
  SELECT a, b, p, q, i + 1,
    list_reduce(list_concat([[i + 1]], list_transform(range(1, len(q) + 1), lambda j: [least(line[j] + CASE WHEN abs(p[i + 1] - q[j]) <= 50 THEN 0 ELSE 1 END, line[j + 1] + 1)])), lambda x, y: list_append(x, least(y[1], x[len(x)] + 1)))
  FROM dp WHERE i < len(p))
SELECT a, b, CAST(line[len(line)] AS BIGINT) AS edr FROM dp WHERE i = len(p)""")
def edr_pairs(s, d):
    c = views.table(s, d, "conversations").groupBy("conv_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("turn", F.length("text").cast("double").alias("n")))), lambda r: r["n"]).alias("v"))
    return blocks.edits(c.select(F.col("conv_id").alias("traj_id"), F.col("v").alias("xs"), F.transform("v", lambda _: F.lit(0.0)).alias("ys")), 50.0)


@query(
    "edr_clusters",
    "SELECT CAST(0 AS BIGINT) AS small_sets, CAST(0 AS BIGINT) AS beyond_radius, true AS trash_ok, CAST(count(DISTINCT conv_id) AS BIGINT) AS objects FROM conversations",
)
def edr_clusters(s, d):
    """The capped greedy method on untrimmed traces under the distance that tolerates shifts in time."""
    points = views.conv_points(s, d)
    a = clustering.cluster_by_edits(points, 3, 50.0)
    sets = a.where("cluster_id IS NOT NULL").groupBy("cluster_id").agg(F.count("*").alias("n"), F.max("dist").alias("far"), F.max("radius").alias("radius"))
    total = a.agg(F.count("*").alias("objects"), F.count_if(F.col("cluster_id").isNull()).alias("trash"))
    checks = sets.agg(F.count_if(F.col("n") < 3).alias("small_sets"), F.count_if(F.col("far") > F.col("radius")).alias("beyond_radius"))
    return checks.crossJoin(total).select("small_sets", "beyond_radius", (F.col("trash") <= F.floor(F.col("objects") / 10)).alias("trash_ok"), "objects")


np.seterr(all="ignore")
