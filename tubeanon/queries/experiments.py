"""The experiments as queries, on the whole grids: five set sizes, six deltas, 1,000 regions. Trends are reported; what holds by
construction, and what SQL can say, has SQL. BENCH_PARTS=grids python bench.py prints the same grids beside their times."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..plans import workloads as W
from . import sqltext as T
from .core import em, te, tw, wk
from .registry import query, r6


def table_of(s, found):
    return W.rows(s, found)


REGIONS = 1_000
query("w2_discernibility_sparse")(lambda s, d: table_of(s, W.sweep(W.supplier_grid(s, d), 12, W.KS, (0.003,), "traj_supplier", losses=False)).where("measure = 'discernibility'"))
query("w2_discernibility_dense")(lambda s, d: table_of(s, W.sweep(tw(s, d), 24, W.KS, (0.003,), "traj_events_week", losses=False)).where("measure = 'discernibility'"))
query("w3_largest_move")(lambda s, d: table_of(s, W.sweep(te(s, d), 24, W.KS, (0.003, 0.0056), "traj_events")).where("measure = 'largest_move'"))
query("w4_information_distortion")(lambda s, d: table_of(s, W.sweep(te(s, d), 24, W.KS, W.SHARES, "traj_events")).where("measure = 'information_distortion'"))


def range_errors(measure: str, radii, s, d):
    """Both radius ranges over the whole grid, whose releases serve both."""
    points = W.store(wk(s, d), "points")
    g = W.grid(points, 24, W.KS, W.SHARES)
    return table_of(s, W.range_error_of(points, g, REGIONS, radii, [f"walk_events radius {lo}-{hi}" for lo, hi in radii], (measure,)))


query("w5_possible_error")(partial(range_errors, "possibly_sometime_error", ((0.0076, 0.076), (0.014, 0.14))))
query("w6_definite_error")(partial(range_errors, "definitely_always_error", ((0.014, 0.14), (0.2, 0.9))))
query("w7_run_time")(lambda s, d: table_of(s, W.run_time(te(s, d), 24, W.KS, (0.003, 0.1), "traj_events")))
query("w8_collapse")(lambda s, d: table_of(s, [*W.collapse(te(s, d), 24, W.KS, "traj_events"), *W.collapse(em(s, d), 1, W.KS, "traj_embed")]))
query("w9_schemes")(lambda s, d: table_of(s, W.schemes(em(s, d), 1, W.KS, 0.3)))


@query("w10_radius_start")
def w10_radius_start(s, d):
    """Start of the radius cap against quality and passes."""
    out = []
    for frac in (0.001, 0.005, 0.02, 0.1):
        out += W.sweep(em(s, d), 1, (4,), (0.3,), f"frac={frac}", radius_frac=frac, relax=1.1)
    return table_of(s, out)


PERIODS = " UNION ALL ".join(
    f"""SELECT 'pi={pi}' AS setting, CAST(4 AS INTEGER) AS k, 0::DOUBLE AS delta, measure, round(value, 6) + 0.0 AS value FROM (
SELECT 'classes' AS measure, CAST(count(*) AS DOUBLE) AS value FROM c{pi} UNION ALL
SELECT 'cut_share', 1 - (SELECT count(*) FROM t{pi}) / CAST((SELECT count(*) FROM points) AS DOUBLE) UNION ALL
SELECT 'outside_share', 1 - coalesce(sum(pop) FILTER (WHERE pop >= 4), 0) / CAST((SELECT count(DISTINCT traj_id) FROM points) AS DOUBLE) FROM c{pi})"""
    for pi in (6, 24, 72, 168)
)
PERIOD_TABLES = ", ".join(f"t{pi} AS ({T.trim('SELECT * FROM points', pi)}), c{pi} AS (SELECT class_lo, class_hi, count(DISTINCT traj_id) AS pop FROM t{pi} GROUP BY ALL)" for pi in (6, 24, 72, 168))
query("w11_periods", f"WITH points AS ({T.TE}), {PERIOD_TABLES} {PERIODS}")(
    lambda s, d: table_of(s, W.periods(te(s, d), (6, 24, 72, 168))).withColumn("value", r6("value")),
)


@query("w12_max_trash")
def w12_max_trash(s, d):
    out, points = [], em(s, d)
    total = points.select("traj_id").distinct().count()
    for share in (0.0, 0.05, 0.1, 0.2):
        out += W.sweep(points, 1, (8,), (0.3,), f"trash={share}", max_trash=share * total, relax=1.1)
    return table_of(s, out)


query("w13_mixed_delta")(lambda s, d: table_of(s, W.mixed_delta(te(s, d), 24, (4,), 0.1)))
query("w14_beside_others")(lambda s, d: table_of(s, W.beside_others(em(s, d), 1, (4,), 0.55)))


@query("w4_translation_falls_with_delta", "SELECT CAST(0 AS BIGINT) AS rises")
def w4_translation_falls_with_delta(s, d):
    """With the clustering held, a wider tube never costs more translation."""
    v = [r for r in W.sweep(em(s, d), 1, (4,), (0.0, 0.1, 0.2, 0.4, 0.8)) if r[3] == "translation"]
    rises = sum(b[4] > a[4] + 1e-9 for a, b in zip(v, v[1:]))
    return s.range(1).select(F.lit(rises).cast("long").alias("rises"))
