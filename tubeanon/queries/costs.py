"""Queries on measures and on uncertain range counts."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..operators import classes, measures, ranges, translate
from ..sources import views
from . import sqltext as T
from .core import EM, EM60_SQL, LABELS, cu, em, embed60_release, label_assignment, su, te, tw, wk
from .registry import fixture, query, r6, s6

PULLED = T.pull(EM, LABELS, "0.15::DOUBLE / 2")
MOVED = f"SELECT o.traj_id, o.t, sqrt((o.x - p.x) * (o.x - p.x) + (o.y - p.y) * (o.y - p.y)) AS moved FROM ({EM}) o JOIN ({PULLED}) p ON o.traj_id = p.traj_id AND o.t = p.t"


def pulled(s, d):
    return translate.pull_into_tube(em(s, d), label_assignment(s, d), 0.15)


query("td_by_label", f"SELECT traj_id, {s6('sum(moved)', 'td')} FROM ({MOVED}) GROUP BY traj_id")(
    lambda s, d: measures.translation_distortion(em(s, d), pulled(s, d)).select("traj_id", r6("td")),
)
query("ttd_by_label", f"SELECT {s6('sum(moved)', 'ttd')} FROM ({MOVED})")(lambda s, d: measures.total_translation(em(s, d), pulled(s, d)).select(r6("ttd")))
query("max_move", f"SELECT {s6('max(moved)', 'omega')} FROM ({MOVED})")(lambda s, d: measures.max_translation(em(s, d), pulled(s, d)).select(r6("omega")))


@query(
    "discern_label",
    "SELECT CAST(sum(CASE WHEN label = 0 THEN n * total ELSE n * n END) AS BIGINT) AS dm FROM (SELECT label, count(*) AS n FROM embeddings GROUP BY label) CROSS JOIN (SELECT count(*) AS total FROM embeddings)",
)
def discern_label(s, d):
    a = label_assignment(s, d).withColumn("cluster_id", F.when(F.col("cluster_id") != 0, F.col("cluster_id")))
    return measures.discernibility(a, views.table(s, d, "embeddings").count())


TRIM = T.trim(T.TE, 24)


@query(
    "id_trim_only",
    f"SELECT traj_id, {s6('CAST(sum(CASE WHEN c.t IS NULL THEN 10 ELSE 0 END) AS DOUBLE)', 'id')} FROM ({T.TE}) p LEFT JOIN (SELECT traj_id AS k, t FROM ({TRIM})) c ON c.k = p.traj_id AND c.t = p.t GROUP BY traj_id",
)
def id_trim_only(s, d):
    points = te(s, d)
    return measures.traj_distortion(points, classes.trim_to_period(points, 24).select("traj_id", "t", "x", "y"), 10.0).select("traj_id", r6("id"))


@query(
    "info_distortion_label",
    f"SELECT {s6('max(moved)', 'omega')}, {s6('sum(moved) + (max(n) - count(*)) * max(moved)', 'id')} FROM (SELECT * FROM ({MOVED}) WHERE traj_id % 5 <> 0) CROSS JOIN (SELECT count(*) AS n FROM ({EM}))",
)
def info_distortion_label(s, d):
    """Every fifth trajectory is left out after the pull: its points cost the largest move each."""
    return measures.info_distortion(em(s, d), pulled(s, d).where("traj_id % 5 <> 0")).select(r6("omega"), r6("id"))


@query(
    "loss_kinds",
    f"""WITH o AS (SELECT * FROM ({T.TE})), c AS (SELECT * FROM ({TRIM})), p AS (SELECT traj_id AS k, t AS pt, CASE WHEN x > 60 THEN 60 ELSE x END AS px, y AS py FROM c WHERE traj_id % 10 <> 0),
named AS (SELECT CASE WHEN px IS NOT NULL AND px = x AND py = y THEN 'kept' WHEN px IS NOT NULL THEN 'moved' WHEN alive THEN 'cut' ELSE 'removed' END AS kind, class_lo
  FROM o LEFT JOIN p ON p.k = o.traj_id AND p.pt = o.t LEFT JOIN (SELECT DISTINCT k AS ak, true AS alive FROM p) a ON a.ak = o.traj_id LEFT JOIN (SELECT traj_id AS ck, min(class_lo) AS class_lo FROM c GROUP BY traj_id) q ON q.ck = o.traj_id)
SELECT kind, class_lo, count(*) AS n FROM named GROUP BY GROUPING SETS ((kind, class_lo), (kind))""",
)
def loss_kinds(s, d):
    points = te(s, d)
    classed = classes.trim_to_period(points, 24)
    p = classed.where("traj_id % 10 <> 0").select("traj_id", "t", F.when(F.col("x") > 60, 60.0).otherwise(F.col("x")).alias("x"), "y")
    return measures.loss_breakdown(points, p, classed)


CARDS = {
    "traj_events": (te, T.TE, 24), "traj_events_week": (tw, T.TW, 24), "walk_events": (wk, T.WK, 24), "traj_embed": (em, EM, 1),
    "traj_supplier": (su, T.SU, 12), "traj_customer": (cu, T.CU, 12), "traj_conv": (views.conv_points, T.conv(), 2),
}
_BOX = "sqrt((max(x) - min(x)) * (max(x) - min(x)) + (max(y) - min(y)) * (max(y) - min(y))) / 2"


@query(
    "dataset_card",
    " UNION ALL ".join(
        f"SELECT '{n}' AS view, {s6('half_d', 'semi_diag')}, n_traj, CAST({pi} AS BIGINT) AS pi, n_classes, max_span, max_pop FROM (SELECT {_BOX} AS half_d, count(DISTINCT traj_id) AS n_traj FROM ({q})) CROSS JOIN (SELECT count(*) AS n_classes, max(class_hi - class_lo) AS max_span, max(pop) AS max_pop FROM (SELECT class_lo, class_hi, count(DISTINCT traj_id) AS pop FROM ({T.trim(q, pi)}) GROUP BY ALL))"
        for n, (_, q, pi) in CARDS.items()
    ),
)
def dataset_card(s, d):
    out = None
    for name, (load, _, pi) in CARDS.items():
        points = load(s, d)
        one = measures.dataset_card(points, classes.trim_to_period(points, pi), pi).select(
            F.lit(name).alias("view"), r6("semi_diag"), "n_traj", "pi", "n_classes", "max_span", "max_pop",
        )
        out = one if out is None else out.unionByName(one)
    return out


fixture(
    "trash_report_60", EM60_SQL(f"SELECT role, count(*) AS n, {s6('count(*) / 60e0', 'rate')} FROM assignment GROUP BY role"),
)(lambda s, d: measures.trash_report(embed60_release(s, d).assignment, 60).select("role", "n", r6("rate")))
fixture(
    "radius_report_60",
    EM60_SQL(f"SELECT cluster_id, count(*) AS size, {s6('max(dist)', 'radius')} FROM assignment WHERE cluster_id IS NOT NULL GROUP BY cluster_id"),
)(lambda s, d: measures.radius_report(embed60_release(s, d).assignment).select("cluster_id", "size", r6("radius")))


# Range predicates over the walk, 40 circles


REG = T.regions(T.WK, 40, 0.05, 0.5, 2, 8)
DELTA = 40.0


def regions_of(points):
    return ranges.make_regions(points, 40, 0.05, 0.5, 2, 8)


query(
    "regions_40", f"SELECT qid, {s6('cx', 'cx')}, {s6('cy', 'cy')}, {s6('r', 'r')}, tb, te FROM ({REG})",
)(lambda s, d: regions_of(wk(s, d)).select("qid", r6("cx"), r6("cy"), r6("r"), "tb", "te"))


def count_query(predicate: str, mode: str, s, d):
    points = wk(s, d)
    regions = regions_of(points)
    return ranges.counts(ranges.matches(points, regions, predicate, DELTA, mode), regions)


_SEG, _TICK = T.motion(T.WK, REG), T.motion(T.WK, REG, ticks=True)
for _name, _predicate, _mode, _where in (
    ("psi_ticks", "possibly_sometime", "ticks", f"dmin <= r + {DELTA}"),
    ("psi_segments", "possibly_sometime", "segments", f"dmin <= r + {DELTA}"),
    ("dai_ticks", "definitely_always", "ticks", f"covers AND dmax <= r - {DELTA}"),
    ("dai_segments", "definitely_always", "segments", f"covers AND dmax <= r - {DELTA}"),
    ("pai_count", "possibly_always", "segments", f"covers AND dmax <= r + {DELTA}"),
    ("api_count", "always_possibly", "segments", f"covers AND dmax <= r + {DELTA}"),
    ("sdi_count", "sometime_definitely", "segments", f"dmin <= r - {DELTA}"),
    ("dsi_sampled", "definitely_sometime", "ticks", f"dmin <= r - {DELTA}"),
):
    query(_name, T.count_where(_SEG if _mode == "segments" else _TICK, REG, _where))(partial(count_query, _predicate, _mode))

POSSIBLE, DEFINITE = T.count_where(_SEG, REG, f"dmin <= r + {DELTA}"), T.count_where(_SEG, REG, f"covers AND dmax <= r - {DELTA}")


@query("q_possible", POSSIBLE)
def q_possible(s, d):
    points = wk(s, d)
    return ranges.q_possible(points, regions_of(points), DELTA)


@query("q_definite", DEFINITE)
def q_definite(s, d):
    points = wk(s, d)
    return ranges.q_definite(points, regions_of(points), DELTA)


@query("q_possible_binned", POSSIBLE)
def q_possible_binned(s, d):
    points = wk(s, d)
    return ranges.q_possible(points, regions_of(points), DELTA, most=0, cell=150.0)


@query("q_definite_binned", DEFINITE)
def q_definite_binned(s, d):
    points = wk(s, d)
    return ranges.q_definite(points, regions_of(points), DELTA, most=0)


@query("q_possible_by_bucket", POSSIBLE)
def q_possible_by_bucket(s, d):
    """By time bucket alone, as motion without a reach is met."""
    points = wk(s, d)
    regions = regions_of(points)
    found = ranges.motion(points, regions, most=0).where(ranges.PREDICATES["possibly_sometime"](DELTA))
    return ranges.counts(found, regions)


def sql_form(condition: str, s, d):
    """The same count as SQL text over a registered view, through expression functions."""
    from ..functions.udfs import register_sql

    register_sql(s)
    points = wk(s, d)
    regions = regions_of(points)
    text = "SELECT g.qid, count(m.traj_id) AS n FROM {regions} g LEFT JOIN {moving} m ON m.qid = g.qid AND " + condition + " GROUP BY g.qid"
    return s.sql(text, regions=regions, moving=ranges.motion(points, regions))


query("sql_q_possible", POSSIBLE)(partial(sql_form, f"psi(m.dmin, m.r, {DELTA}D)"))
query("sql_q_definite", DEFINITE)(partial(sql_form, f"dai(m.dmax, m.covers, m.r, {DELTA}D)"))

#: A release by a fixed grouping (user % 10), so that the measure has a plain oracle.
GROUPS = f"SELECT DISTINCT traj_id, traj_id % 10 AS cluster_id FROM ({T.TE})"
WK_PULLED = T.pull(T.WK, GROUPS, "450::DOUBLE / 2")


def error_sql(where: str) -> str:
    a, b = (T.count_where(T.motion(p, REG), REG, where) for p in (T.WK, WK_PULLED))
    return f"SELECT {s6('avg(CASE WHEN greatest(a.n, b.n) > 0 THEN CAST(abs(a.n - b.n) AS DOUBLE) / greatest(a.n, b.n) ELSE 0 END)', 'avg_err')}, count(*) AS n_queries FROM ({a}) a JOIN ({b}) b ON a.qid = b.qid"


def error_query(count, s, d):
    points = wk(s, d)
    regions = regions_of(points)
    groups = points.select("traj_id").distinct().withColumn("cluster_id", F.col("traj_id") % 10)
    moved = translate.pull_into_tube(points, groups, 450.0)
    return measures.range_distortion(count(points, regions, 450.0), count(moved, regions, 450.0)).select(r6("avg_err"), "n_queries")


query("range_err_possible", error_sql("dmin <= r + 450"))(partial(error_query, ranges.q_possible))
query("range_err_definite", error_sql("covers AND dmax <= r - 450"))(partial(error_query, ranges.q_definite))
