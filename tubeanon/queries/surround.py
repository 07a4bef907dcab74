"""The relational operators around the methods, each on trajectory-relevant content."""

from __future__ import annotations

import re

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import blocks, classes, resample, vectors
from ..sources import views
from . import sqltext as T
from .core import EM, em, em_classed, te
from .costs import REG, regions_of, wk
from .registry import query, r6, s6

RAW = T.RAW["traj_events"]
TRIM = T.trim(T.TE, 24)
SXY = f"{s6('x', 'x')}, {s6('y', 'y')}"


def ev(s, d):
    return views.table(s, d, "events")


def xy():
    return [r6("x"), r6("y")]


def trimmed(s, d):
    return classes.trim_to_period(te(s, d), 24)


def clipped(s, d):
    """A stand-in release by a rule: trimmed, every tenth object away, x capped at 60."""
    return trimmed(s, d).where("traj_id % 10 <> 0").select("traj_id", "t", F.least("x", F.lit(60.0)).alias("x"), "y")


CLIPPED = f"SELECT traj_id, t, least(x, 60) AS x, y FROM ({TRIM}) WHERE traj_id % 10 <> 0"


# Scans, filters, predicates


query("scan_points", "SELECT event_id, user_id, event_type, value FROM events")(lambda s, d: ev(s, d).select("event_id", "user_id", "event_type", "value"))
query("scan_filter_pushdown", "SELECT event_id, user_id, value FROM events WHERE ts >= TIMESTAMP '2024-01-08' AND ts < TIMESTAMP '2024-01-15' AND value > 50")(
    lambda s, d: ev(s, d).where("ts >= timestamp_ntz '2024-01-08' AND ts < timestamp_ntz '2024-01-15' AND value > 50").select("event_id", "user_id", "value")
)
query("clip_time_space", f"SELECT traj_id, t, {SXY} FROM ({T.TE}) WHERE t BETWEEN 100 AND 200 AND x BETWEEN 20 AND 60 AND y BETWEEN 30 AND 70")(
    lambda s, d: te(s, d).where(F.col("t").between(100, 200) & F.col("x").between(20, 60) & F.col("y").between(30, 70)).select("traj_id", "t", *xy()),
)


@query(
    "pred_case_null",
    f"SELECT o.traj_id, o.t, CASE WHEN p.x IS NULL THEN 'gone' WHEN p.x IS NOT DISTINCT FROM o.x AND p.y IS NOT DISTINCT FROM o.y THEN 'same' ELSE 'moved' END AS state FROM ({T.TE}) o LEFT JOIN ({CLIPPED}) p ON p.traj_id = o.traj_id AND p.t = o.t",
)
def pred_case_null(s, d):
    p = clipped(s, d).select("traj_id", "t", F.col("x").alias("px"), F.col("y").alias("py"))
    j = te(s, d).join(p, ["traj_id", "t"], "left")
    return j.select(
        "traj_id", "t",
        F.when(F.col("px").isNull(), "gone").when(F.col("px").eqNullSafe(F.col("x")) & F.col("py").eqNullSafe(F.col("y")), "same").otherwise("moved").alias("state"),
    )


# Joins


BOUNDS = f"SELECT traj_id, min(t) AS lo, max(t) AS hi FROM ({TRIM}) GROUP BY traj_id"


def bounds(s, d):
    return trimmed(s, d).groupBy("traj_id").agg(F.min("t").alias("lo"), F.max("t").alias("hi"))


query(
    "join_hash_equi", f"SELECT p.traj_id, t, lo, hi FROM ({T.TE}) p JOIN ({BOUNDS}) b ON p.traj_id = b.traj_id",
)(lambda s, d: te(s, d).join(bounds(s, d).hint("shuffle_hash"), "traj_id").select("traj_id", "t", "lo", "hi"))
query("join_sort_merge", f"SELECT o.traj_id, o.t, {s6('p.x - o.x', 'dx')} FROM ({T.TE}) o JOIN ({CLIPPED}) p ON o.traj_id = p.traj_id AND o.t = p.t")(
    lambda s, d: te(s, d).join(
        clipped(s, d).select("traj_id", "t", F.col("x").alias("px")).hint("merge"), ["traj_id", "t"],
    ).select("traj_id", "t", r6(F.col("px") - F.col("x"), "dx"))
)


@query(
    "join_broadcast_class",
    f"SELECT traj_id, t, pop FROM ({TRIM}) p JOIN (SELECT class_lo AS a, class_hi AS b, count(DISTINCT traj_id) AS pop FROM ({TRIM}) GROUP BY ALL) ON a = class_lo AND b = class_hi",
)
def join_broadcast_class(s, d):
    c = trimmed(s, d)
    sizes = classes.class_sizes(c, 5).select("class_lo", "class_hi", "pop")  # a row for each class: bounded by (days)^2
    return c.join(F.broadcast(sizes), ["class_lo", "class_hi"]).select("traj_id", "t", "pop")


@query(
    "join_nested_loop_circle",
    f"SELECT qid, count(*) AS n FROM ({T.WK}) p JOIN ({REG}) g ON t BETWEEN tb AND te AND (x - cx) * (x - cx) + (y - cy) * (y - cy) <= r * r GROUP BY qid",
)
def join_nested_loop_circle(s, d):
    p = wk(s, d)
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    return p.join(
        F.broadcast(regions_of(p)), F.col("t").between(F.col("tb"), F.col("te")) & (dx * dx + dy * dy <= F.col("r") * F.col("r")),
    ).groupBy("qid").agg(F.count("*").alias("n"))


@query(
    "join_range_region",
    f"SELECT qid, traj_id, count(*) AS n FROM ({T.WK}) p JOIN ({REG}) g ON t BETWEEN tb AND te AND abs(x - cx) <= r AND abs(y - cy) <= r GROUP BY qid, traj_id",
)
def join_range_region(s, d):
    """A range join as an equi-join on time buckets."""
    p, b = wk(s, d), 12
    g = regions_of(p).withColumn("bucket", F.explode(F.sequence(F.floor(F.col("tb") / b), F.floor(F.col("te") / b))))
    m = p.withColumn("bucket", F.floor(F.col("t") / b)).join(g, "bucket").where(F.col("t").between(F.col("tb"), F.col("te")))
    return m.where((F.abs(F.col("x") - F.col("cx")) <= F.col("r")) & (F.abs(F.col("y") - F.col("cy")) <= F.col("r"))).groupBy("qid", "traj_id").agg(F.count("*").alias("n"))


TRIPS = f"SELECT traj_id, trip, CAST(floor(min(h)) AS BIGINT) AS lo, CAST(floor(max(h)) AS BIGINT) AS hi FROM (SELECT *, sum(cut) OVER (PARTITION BY traj_id ORDER BY h ROWS UNBOUNDED PRECEDING) AS trip FROM (SELECT *, CASE WHEN h - lag(h) OVER (PARTITION BY traj_id ORDER BY h) > 24 THEN 1 ELSE 0 END AS cut FROM ({RAW}))) GROUP BY traj_id, trip"


@query(
    "join_interval_overlap",
    f"WITH i AS ({TRIPS}) SELECT a.traj_id AS a, b.traj_id AS b, count(*) AS n FROM i a JOIN i b ON a.traj_id < b.traj_id AND a.lo <= b.hi AND b.lo <= a.hi GROUP BY ALL",
)
def join_interval_overlap(s, d):
    """Overlapping trips of all pairs of objects by blocks: nearly all pairs overlap, so that matches would be the square of the input."""
    t = resample.segment(views.events_raw(s, d), 24).groupBy("traj_id", "trip").agg(F.floor(F.min("h")).alias("lo"), F.floor(F.max("h")).alias("hi"))
    return blocks.overlaps(t)


@query(
    "join_asof_report",
    "SELECT e.event_id, c.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON e.user_id = c.user_id AND e.ts >= c.ts",
)
def join_asof_report(s, d):
    """Each error with its user's last click: one window over the union, no join."""
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)
    e = ev(s, d).where(F.col("event_type").isin("error", "click")).withColumn(
        "click_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w),
    )
    return e.where("event_type = 'error'").select("event_id", "click_id")


INSIDE = f"SELECT DISTINCT traj_id FROM ({T.TE}) WHERE x > 95 AND y > 90"
query("join_semi_inside", f"SELECT DISTINCT user_id FROM events WHERE user_id IN ({INSIDE})")(
    lambda s,
    d: ev(s, d).select("user_id").distinct().join(te(s, d).where("x > 95 AND y > 90").select(F.col("traj_id").alias("user_id")), "user_id", "left_semi"),
)
query("join_anti_removed", f"SELECT DISTINCT user_id FROM events WHERE user_id NOT IN (SELECT traj_id FROM ({CLIPPED}))")(
    lambda s, d: ev(s, d).select("user_id").distinct().join(clipped(s, d).select(F.col("traj_id").alias("user_id")), "user_id", "left_anti"),
)
query("join_left_loss", f"SELECT o.traj_id, CAST(sum(CASE WHEN p.t IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS lost FROM ({T.TE}) o LEFT JOIN ({CLIPPED}) p ON o.traj_id = p.traj_id AND o.t = p.t GROUP BY o.traj_id")(
    lambda s, d: te(s, d).join(
        clipped(s, d).select("traj_id", "t", F.lit(1).alias("there")), ["traj_id", "t"], "left",
    ).groupBy("traj_id").agg(F.sum(F.when(F.col("there").isNull(), 1).otherwise(0)).alias("lost"))
)


@query(
    "join_full_diff",
    f"SELECT CASE WHEN a.t IS NULL THEN 'right' WHEN b.t IS NULL THEN 'left' ELSE 'both' END AS side, count(*) AS n FROM (SELECT * FROM ({T.TE}) WHERE t < 400) a FULL JOIN (SELECT * FROM ({T.TE}) WHERE t >= 300) b ON a.traj_id = b.traj_id AND a.t = b.t GROUP BY side",
)
def join_full_diff(s, d):
    a = te(s, d).where("t < 400").select("traj_id", "t", F.lit(1).alias("a"))
    b = te(s, d).where("t >= 300").select("traj_id", "t", F.lit(1).alias("b"))
    return a.join(b, ["traj_id", "t"], "full").groupBy(F.when(F.col("a").isNull(), "right").when(F.col("b").isNull(), "left").otherwise("both").alias("side")).agg(F.count("*").alias("n"))


query("join_cross_small", f"SELECT qid, k FROM ({REG}) CROSS JOIN (VALUES (2), (4), (8), (16), (32)) v(k)")(
    lambda s, d: regions_of(wk(s, d)).select("qid").crossJoin(F.broadcast(s.createDataFrame([(k,) for k in (2, 4, 8, 16, 32)], "k int"))),
)


@query(
    "join_lateral_topk",
    f"SELECT i AS traj_id, j AS nn, {s6('w', 'd')} FROM (SELECT *, row_number() OVER (PARTITION BY i ORDER BY w, j) AS n FROM ({T.distances(EM)}) WHERE i >= 0 AND i <> j) WHERE n <= 3",
)
def join_lateral_topk(s, d):
    """The nearest of each trajectory come from blocks; the lateral subquery ranks them beside their trajectory."""
    rows = vectors.to_vectors(em_classed(s, d))
    near = blocks.nearest(rows, 3).groupBy("traj_id").agg(F.collect_list(F.struct("d", "nn")).alias("near"))
    return s.sql(
        """SELECT a.traj_id, b.nn, round(b.d, 6) + 0.0D AS d FROM {rows} a, LATERAL (
  SELECT o.near.nn AS nn, o.near.d AS d FROM (SELECT explode(a.near) AS near) o) b""",
        rows=near,
    )


@query(
    "join_self_coloc",
    f"SELECT a.traj_id AS a, b.traj_id AS b, {s6('sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))', 'd')} FROM ({T.TE}) a JOIN ({T.TE}) b ON a.t = b.t AND a.traj_id < b.traj_id WHERE a.t = 360 AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 16",
)
def join_self_coloc(s, d):
    """Pairs within 4 of each other at one tick, by cells of that width."""
    p = te(s, d).where("t = 360").withColumns({"gx": F.floor(F.col("x") / 4), "gy": F.floor(F.col("y") / 4)})
    near = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
    o = p.withColumn("n", near).select(
        F.col("traj_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"), (F.col("gx") + F.col("n.i")).alias("gx"),
        (F.col("gy") + F.col("n.j")).alias("gy"),
    )
    d2 = (F.col("x") - F.col("bx")) * (F.col("x") - F.col("bx")) + (F.col("y") - F.col("by")) * (F.col("y") - F.col("by"))
    return p.join(o, ["gx", "gy"]).where("traj_id < b").withColumn("d2", d2).where("d2 <= 16").select(F.col("traj_id").alias("a"), "b", r6(F.sqrt("d2"), "d"))


@query(
    "join_star",
    "SELECT r_name, CAST(month(o_orderdate) AS INTEGER) AS month, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE year(o_orderdate) = 1997 GROUP BY ALL",
)
def join_star(s, d):
    li, o, c, n, r = (views.table(s, d, t) for t in ("lineitem", "orders", "customer", "nation", "region"))
    o = o.where(F.year("o_orderdate") == 1997).select("o_orderkey", "o_custkey", "o_orderdate")
    j = li.select("l_orderkey", "l_quantity").join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(
        c.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"),
    )
    j = j.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", F.month("o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


# Aggregates


query("agg_hash_basic", f"SELECT user_id, count(*) AS n, {s6('avg(value)', 'mean')}, {s6('min(value)', 'least')}, {s6('max(value)', 'most')}, {s6('stddev_samp(value)', 'sd')} FROM events GROUP BY user_id")(
    lambda s, d: ev(s, d).groupBy("user_id").agg(
        F.count("*").alias("n"), r6(F.avg("value"), "mean"), r6(F.min("value"), "least"), r6(F.max("value"), "most"),
        r6(F.stddev_samp("value"), "sd"),
    )
)
query("agg_sort_collect", "SELECT user_id, CAST(date_trunc('day', ts) AS DATE) AS day, string_agg(event_type, '>' ORDER BY ts) AS trace FROM events GROUP BY ALL")(
    lambda s, d: ev(s, d).groupBy("user_id", F.to_date("ts").alias("day")).agg(F.concat_ws(">", F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_type"))), lambda r: r["event_type"])).alias("trace"))
)
query("agg_distinct_cells", f"SELECT traj_id, count(DISTINCT (floor(x / 10), floor(y / 10))) AS cells FROM ({T.TE}) GROUP BY traj_id")(
    lambda s, d: te(s, d).groupBy("traj_id").agg(F.count_distinct(F.floor(F.col("x") / 10), F.floor(F.col("y") / 10)).alias("cells")),
)
query("agg_approx_cells")(
    lambda s,
    d: te(s, d).groupBy("traj_id").agg(F.approx_count_distinct(F.struct(F.floor(F.col("x") / 10), F.floor(F.col("y") / 10))).alias("cells")),
)

STEPS = f"SELECT traj_id, sqrt((x - px) * (x - px) + (y - py) * (y - py)) AS step FROM (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id ORDER BY h)) WHERE px IS NOT NULL"


def steps(s, d):
    w = Window.partitionBy("traj_id").orderBy("h")
    dx, dy = F.col("x") - F.lag("x").over(w), F.col("y") - F.lag("y").over(w)
    return views.events_raw(s, d).withColumns({"step": F.sqrt(dx * dx + dy * dy), "dx": dx, "dy": dy, "dh": F.col("h") - F.lag("h").over(w)}).where("step IS NOT NULL")


query("agg_percentile_step", f"SELECT traj_id, {s6('quantile_cont(step, 0.25)', 'q1')}, {s6('quantile_cont(step, 0.5)', 'q2')}, {s6('quantile_cont(step, 0.75)', 'q3')} FROM ({STEPS}) GROUP BY traj_id")(
    lambda s, d: steps(s, d).groupBy("traj_id").agg(*(r6(F.percentile("step", q), n) for q, n in ((0.25, "q1"), (0.5, "q2"), (0.75, "q3"))))
)
query("agg_approx_percentile_step")(lambda s, d: steps(s, d).groupBy("traj_id").agg(F.percentile_approx("step", 0.5, 1000).alias("q2")))
query(
    "agg_rollup_class",
    f"SELECT class_lo, class_hi, count(*) AS n, count(DISTINCT traj_id) AS objects FROM ({TRIM}) GROUP BY ROLLUP (class_lo, class_hi)",
)(lambda s, d: trimmed(s, d).rollup("class_lo", "class_hi").agg(F.count("*").alias("n"), F.count_distinct("traj_id").alias("objects")))
query(
    "agg_cube_type_day", "SELECT event_type, CAST(dayofweek(ts) AS INTEGER) AS dow, count(*) AS n FROM events GROUP BY CUBE (event_type, dow)",
)(lambda s, d: ev(s, d).withColumn("dow", F.dayofweek("ts") - 1).cube("event_type", "dow").agg(F.count("*").alias("n")))


@query(
    "agg_grouping_sets_loss",
    f"SELECT state, band, count(*) AS n FROM (SELECT CASE WHEN p.t IS NULL THEN 'gone' ELSE 'there' END AS state, o.traj_id % 5 AS band FROM ({T.TE}) o LEFT JOIN ({CLIPPED}) p ON o.traj_id = p.traj_id AND o.t = p.t) GROUP BY GROUPING SETS ((state, band), (state), ())",
)
def agg_grouping_sets_loss(s, d):
    j = te(s, d).join(clipped(s, d).select("traj_id", "t", F.lit(1).alias("there")), ["traj_id", "t"], "left")
    rows = j.select(F.when(F.col("there").isNull(), "gone").otherwise("there").alias("state"), (F.col("traj_id") % 5).alias("band"))
    return s.sql("SELECT state, band, count(*) AS n FROM {rows} GROUP BY GROUPING SETS ((state, band), (state), ())", rows=rows)


query(
    "agg_having_small_class",
    f"SELECT class_lo, class_hi, count(DISTINCT traj_id) AS n FROM ({TRIM}) GROUP BY ALL HAVING count(DISTINCT traj_id) < 20",
)(lambda s, d: trimmed(s, d).groupBy("class_lo", "class_hi").agg(F.count_distinct("traj_id").alias("n")).where("n < 20"))


@query(
    "agg_maxby_farthest",
    f"WITH c AS ({TRIM}), m AS (SELECT class_lo AS a, class_hi AS b, t AS mt, avg(x) AS mx, avg(y) AS my FROM c GROUP BY ALL), f AS (SELECT class_lo, class_hi, traj_id, sqrt(sum((x - mx) * (x - mx) + (y - my) * (y - my))) AS d FROM c JOIN m ON a = class_lo AND b = class_hi AND mt = t GROUP BY ALL) SELECT class_lo, class_hi, arg_max(traj_id, (d, -traj_id)) AS traj_id, {s6('max(d)', 'd')} FROM f GROUP BY class_lo, class_hi",
)
def agg_maxby_farthest(s, d):
    c = trimmed(s, d)
    w = Window.partitionBy("class_lo", "class_hi", "t")
    dx, dy = F.col("x") - F.avg("x").over(w), F.col("y") - F.avg("y").over(w)
    f = c.withColumn("d2", dx * dx + dy * dy).groupBy("class_lo", "class_hi", "traj_id").agg(F.sqrt(F.sum("d2")).alias("d"))
    return f.groupBy("class_lo", "class_hi").agg(F.max_by("traj_id", F.struct("d", -F.col("traj_id"))).alias("traj_id"), r6(F.max("d"), "d"))


query("agg_bool_inside", f"SELECT traj_id, bool_and(x < 100) AS always, bool_or(x > 90) AS ever FROM ({T.TE}) GROUP BY traj_id")(
    lambda s, d: te(s, d).groupBy("traj_id").agg(F.bool_and(F.col("x") < 100).alias("always"), F.bool_or(F.col("x") > 90).alias("ever")),
)
TYPES = ["click", "error", "purchase", "signup", "view"]
query(
    "agg_pivot_type",
    "SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (WHERE event_type = '{t}'), 0) AS {t}" for t in TYPES) + " FROM events GROUP BY user_id",
)(lambda s, d: ev(s, d).groupBy("user_id").pivot("event_type", TYPES).count())


# Windows


query(
    "win_step_length",
    f"SELECT traj_id, {s6('h', 'h')}, {s6('sqrt((x - px) * (x - px) + (y - py) * (y - py))', 'step')} FROM (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id ORDER BY h)) WHERE px IS NOT NULL",
)(lambda s, d: steps(s, d).select("traj_id", r6("h"), r6("step")))
query("win_speed", f"SELECT traj_id, {s6('h', 'h')}, {s6('sqrt((x - px) * (x - px) + (y - py) * (y - py)) / (h - ph)', 'speed')} FROM (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py, lag(h) OVER w AS ph FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id ORDER BY h)) WHERE px IS NOT NULL AND h - ph > 0.5")(
    lambda s, d: steps(s, d).where("dh > 0.5").select("traj_id", r6("h"), r6(F.col("step") / F.col("dh"), "speed"))
)
query(
    "win_heading",
    f"SELECT traj_id, {s6('h', 'h')}, {s6('atan2(y - py, x - px)', 'heading')} FROM (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id ORDER BY h)) WHERE px IS NOT NULL",
)(lambda s, d: steps(s, d).select("traj_id", r6("h"), r6(F.atan2("dy", "dx"), "heading")))
query("win_moving_mean", f"SELECT traj_id, {s6('h', 'h')}, {s6('avg(x) OVER w', 'x')}, {s6('avg(y) OVER w', 'y')} FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id ORDER BY h ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)")(
    lambda s, d: views.events_raw(s, d).select(
        "traj_id", r6("h"), *(r6(F.avg(c).over(Window.partitionBy("traj_id").orderBy("h").rowsBetween(-2, 2)), c) for c in ("x", "y")),
    )
)
TICKED = f"SELECT traj_id, CAST(floor(h) AS BIGINT) AS t, x FROM ({RAW})"
query("win_range_density", f"SELECT traj_id, t, count(*) OVER (PARTITION BY traj_id ORDER BY t RANGE BETWEEN 24 PRECEDING AND CURRENT ROW) AS n FROM ({TICKED})")(
    lambda s, d: views.events_raw(s, d).select("traj_id", F.floor("h").alias("t")).withColumn(
        "n", F.count("*").over(Window.partitionBy("traj_id").orderBy("t").rangeBetween(-24, 0)),
    )
)
query("win_cumulative_walk", f"SELECT traj_id, {s6('h', 'h')}, {SXY} FROM ({T.RAW['walk_events']})")(lambda s, d: views.walk_raw(s, d).select("traj_id", r6("h"), *xy()))


@query(
    "win_rank_outlier",
    f"""WITH m AS (SELECT traj_id, round(avg(x), 1) AS v FROM ({T.TE}) GROUP BY traj_id) SELECT traj_id, CAST(rank() OVER w AS INTEGER) AS rnk, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(row_number() OVER (ORDER BY v DESC, traj_id) AS INTEGER) AS rn, CAST(ntile(4) OVER (ORDER BY v DESC, traj_id) AS INTEGER) AS quarter, {s6('percent_rank() OVER w', 'pr')} FROM m WINDOW w AS (ORDER BY v DESC)""",
)
def win_rank_outlier(s, d):
    """Ranks of the objects' mean positions. Only the distinct positions (tenths, so bounded by the domain) pass through the window
    without a key; objects are numbered within their position."""
    m = te(s, d).groupBy("traj_id").agg(F.round(F.avg("x"), 1).alias("v"))
    w = Window.orderBy(F.desc("v"))
    n = F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    before = F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    steps = m.groupBy("v").agg(F.count("*").alias("n")).select("v", before.alias("before"), F.row_number().over(w).alias("dense"), n.alias("total"))
    rows = m.join(steps, "v").withColumn("rn", F.col("before") + F.row_number().over(Window.partitionBy("v").orderBy("traj_id")))
    # ntile(4): the first total % 4 quarters have one row more.
    size, more = F.floor(F.col("total") / 4), F.col("total") % 4
    at, edge = F.col("rn") - 1, more * (size + 1)
    quarter = F.when(at < edge, F.floor(at / (size + 1))).otherwise(more + F.floor((at - edge) / F.greatest(size, F.lit(1)))) + 1
    pr = F.when(F.col("total") > 1, F.col("before") / (F.col("total") - 1)).otherwise(0.0)
    return rows.select(
        "traj_id", (F.col("before") + 1).cast("int").alias("rnk"), "dense", F.col("rn").cast("int").alias("rn"), quarter.cast("int").alias("quarter"),
        r6(pr, "pr"),
    )


@query(
    "win_first_last_nth",
    f"SELECT DISTINCT traj_id, CAST(floor(h / 24) AS BIGINT) AS day, {s6('first_value(x) OVER w', 'first_x')}, {s6('last_value(x) OVER w', 'last_x')}, {s6('nth_value(x, 3) OVER w', 'third_x')} FROM ({RAW}) WINDOW w AS (PARTITION BY traj_id, floor(h / 24) ORDER BY h ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
)
def win_first_last_nth(s, d):
    e = views.events_raw(s, d).withColumn("day", F.floor(F.col("h") / 24))
    w = Window.partitionBy("traj_id", "day").orderBy("h").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("traj_id", "day", r6(F.first("x").over(w), "first_x"), r6(F.last("x").over(w), "last_x"), r6(F.nth_value("x", 3).over(w), "third_x")).distinct()


query("win_gap_island", f"SELECT traj_id, CAST(max(trip) + 1 AS BIGINT) AS trips FROM ({TRIPS}) GROUP BY traj_id")(
    lambda s, d: resample.segment(views.events_raw(s, d), 24).groupBy("traj_id").agg((F.max("trip") + 1).alias("trips")),
)


# Sorting, limits, sets


query("sort_global", f"SELECT traj_id, t FROM ({T.TE}) ORDER BY traj_id, t")(lambda s, d: te(s, d).select("traj_id", "t").orderBy("traj_id", "t"))
query("sort_within", f"SELECT traj_id, t FROM ({TRIM})")(
    lambda s,
    d: trimmed(s, d).select("traj_id", "t", "class_lo").repartition("class_lo").sortWithinPartitions("class_lo", "traj_id", "t").drop("class_lo"),
)
query(
    "topk_farthest", f"SELECT traj_id, t, {s6('x', 'x')} FROM ({T.TE}) ORDER BY x DESC, traj_id, t LIMIT 20",
)(lambda s, d: te(s, d).orderBy(F.desc("x"), "traj_id", "t").limit(20).select("traj_id", "t", r6("x")))


@query(
    "topk_nn_per_traj",
    f"SELECT traj_id, {s6('h', 'h')}, {s6('x', 'x')} FROM (SELECT *, row_number() OVER (PARTITION BY traj_id ORDER BY x DESC, h) AS n FROM ({RAW})) WHERE n <= 3",
)
def topk_nn_per_traj(s, d):
    w = Window.partitionBy("traj_id").orderBy(F.desc("x"), "h")
    return views.events_raw(s, d).withColumn("n", F.row_number().over(w)).where("n <= 3").select("traj_id", r6("h"), r6("x"))


query("limit_offset", "SELECT event_id, user_id FROM events ORDER BY event_id LIMIT 50 OFFSET 100")(
    lambda s, d: ev(s, d).orderBy("event_id").offset(100).limit(50).select("event_id", "user_id"),
)
EARLY, LATE = f"SELECT traj_id, t FROM ({T.TE}) WHERE t < 400", f"SELECT traj_id, t FROM ({T.TE}) WHERE t >= 300"


def halves(s, d):
    p = te(s, d).select("traj_id", "t")
    return p.where("t < 400"), p.where("t >= 300")


query("set_union_releases", f"{EARLY} UNION ALL {LATE}")(lambda s, d: halves(s, d)[0].unionByName(halves(s, d)[1]))
query("set_union_distinct", f"{EARLY} UNION {LATE}")(lambda s, d: halves(s, d)[0].unionByName(halves(s, d)[1]).distinct())
query(
    "set_intersect_kept", f"SELECT traj_id FROM ({T.TE}) INTERSECT SELECT traj_id FROM ({CLIPPED})",
)(lambda s, d: te(s, d).select("traj_id").intersect(clipped(s, d).select("traj_id")))
query(
    "set_except_removed", f"SELECT traj_id FROM ({T.TE}) EXCEPT SELECT traj_id FROM ({CLIPPED})",
)(lambda s, d: te(s, d).select("traj_id").subtract(clipped(s, d).select("traj_id")))
query(
    "set_except_all", "SELECT event_type FROM events EXCEPT ALL SELECT event_type FROM events WHERE value > 50",
)(lambda s, d: ev(s, d).select("event_type").exceptAll(ev(s, d).where("value > 50").select("event_type")))


# Subqueries, SQL text


def sql_over_events(text, s, d):
    return s.sql(re.sub(r"\b(FROM|JOIN) events\b", r"\1 {events}", text), events=ev(s, d))


for _name, _text in {
    "sub_exists_inside": "SELECT DISTINCT a.user_id FROM events a WHERE EXISTS (SELECT 1 FROM events b WHERE b.user_id = a.user_id AND b.value > 300)",
    "sub_scalar_mean": "SELECT event_id FROM events WHERE value > 2 * (SELECT avg(value) FROM events)",
    "sub_in_class": "SELECT event_type, count(*) AS n FROM events WHERE user_id IN (SELECT user_id FROM events GROUP BY user_id HAVING count(*) > 70) GROUP BY event_type",
}.items():
    query(_name, _text)(lambda s, d, text=_text: sql_over_events(text, s, d))


PERIODS = """WITH RECURSIVE span AS (SELECT CAST(min({day}) AS INTEGER) AS a, CAST(max({day}) AS INTEGER) AS z FROM events),
p AS (SELECT 0 AS i, a * 24 AS lo, z FROM span UNION ALL SELECT i + 1, lo + 24, z FROM p WHERE lo < z * 24)
SELECT i, lo, count(e.d) AS n FROM p LEFT JOIN (SELECT {day} AS d FROM events) e ON e.d * 24 = p.lo GROUP BY i, lo"""
_FIRST_DAY = views.ORIGIN_HOUR // 24


@query("cte_recursive_periods", PERIODS.format(day=f"CAST(floor(epoch_us(ts) / 8.64e10) AS BIGINT) - {_FIRST_DAY}"))
def cte_recursive_periods(s, d):
    """The periods of a day that the reports span, and how many reports each has."""
    # A recursion stops at a number of levels and rows unless told otherwise.
    text = PERIODS.replace("p AS (", "p(i, lo, z) MAX RECURSION LEVEL 100000 AS (").replace("{day}", "day")
    days = ev(s, d).select(F.floor(views.hour_of(F.col("ts")) / 24).alias("day"))
    return s.sql(re.sub(r"\bFROM events\b", "FROM {events}", text), events=days)


# Scalars


query("str_mask_names", "SELECT c_custkey, regexp_replace(c_name, '[0-9]', '*', 'g') AS masked, substr(c_name, 1, 8) AS head FROM customer")(
    lambda s,
    d: views.table(s, d, "customer").select("c_custkey", F.regexp_replace("c_name", "[0-9]", "*").alias("masked"), F.substring("c_name", 1, 8).alias("head")),
)
query("str_words", "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM conversations) WHERE word <> '' GROUP BY word HAVING count(*) >= 20")(
    lambda s, d: views.table(s, d, "conversations").select(F.explode(F.split("text", " ")).alias("word")).where("word <> ''").groupBy("word").agg(F.count("*").alias("n")).where("n >= 20")
)
query("str_hash_id", "SELECT DISTINCT user_id, sha256('salt' || CAST(user_id AS VARCHAR)) AS pid FROM events")(
    lambda s, d: ev(s, d).select("user_id", F.sha2(F.concat(F.lit("salt"), F.col("user_id").cast("string")), 256).alias("pid")).distinct(),
)
query(
    "date_ticks", "SELECT event_id, CAST(floor(epoch_us(ts) / 3.6e9) AS BIGINT) - 473352 AS tick FROM events",
)(lambda s, d: ev(s, d).select("event_id", F.floor(views.hour_of(F.col("ts"))).alias("tick")))
query("date_trunc_day", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS n FROM events GROUP BY day")(
    lambda s, d: ev(s, d).groupBy(F.to_date(F.date_trunc("day", F.col("ts").cast("timestamp"))).alias("day")).agg(F.count("*").alias("n")),
)
query("date_parts", "SELECT event_id, CAST(hour(ts) AS INTEGER) AS hour, CAST(dayofweek(ts) AS INTEGER) AS dow, strftime(ts, '%Y-%m') AS month FROM events")(
    lambda s,
    d: ev(s, d).select("event_id", F.hour("ts").alias("hour"), (F.dayofweek("ts") - 1).alias("dow"), F.date_format("ts", "yyyy-MM").alias("month")),
)
query("math_polar", f"SELECT traj_id, {s6('h', 'h')}, {s6('sqrt(x * x + y * y)', 'radius')}, {s6('atan2(y, x)', 'angle')} FROM ({RAW})")(
    lambda s,
    d: views.events_raw(s, d).select("traj_id", r6("h"), r6(F.sqrt(F.col("x") * F.col("x") + F.col("y") * F.col("y")), "radius"), r6(F.atan2("y", "x"), "angle")),
)
query(
    "math_round_cell", f"SELECT CAST(floor(x / 25) AS BIGINT) AS gx, CAST(floor(y / 25) AS BIGINT) AS gy, count(*) AS n FROM ({T.TE}) GROUP BY ALL",
)(lambda s, d: te(s, d).groupBy(F.floor(F.col("x") / 25).alias("gx"), F.floor(F.col("y") / 25).alias("gy")).agg(F.count("*").alias("n")))


def emb(s, d):
    return views.table(s, d, "embeddings").withColumn("e", F.col("embedding").cast("array<double>"))


def total(column):
    return F.aggregate(column, F.lit(0.0), lambda a, v: a + v)


EMB = "SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings"
query(
    "arr_vector_norm", f"SELECT vec_id, {s6('sqrt(list_sum(list_transform(e, lambda v: v * v)))', 'norm')} FROM ({EMB})",
)(lambda s, d: emb(s, d).select("vec_id", r6(F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, v: a + v * v)), "norm")))
query("arr_pair_split", f"SELECT vec_id, {s6('list_sum(list_transform(range(1, 65, 2), lambda i: e[i]))', 'sum_x')}, {s6('list_sum(list_transform(range(2, 65, 2), lambda i: e[i]))', 'sum_y')} FROM ({EMB})")(
    lambda s, d: emb(s, d).select("vec_id", r6(total(F.filter("e", lambda _, i: i % 2 == 0)), "sum_x"), r6(total(F.filter("e", lambda _, i: i % 2 == 1)), "sum_y"))
)
query("arr_zip_dist", f"SELECT a.vec_id, {s6('list_sum(list_transform(list_zip(a.e, b.e), lambda p: (p[1] - p[2]) * (p[1] - p[2])))', 'd2')} FROM ({EMB}) a CROSS JOIN (SELECT e FROM ({EMB}) WHERE vec_id = 0) b")(
    lambda s, d: emb(s, d).crossJoin(F.broadcast(emb(s, d).where("vec_id = 0").select(F.col("e").alias("o")))).select(
        "vec_id", r6(F.aggregate(F.zip_with("e", "o", lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda a, v: a + v), "d2"),
    )
)
query("arr_filter_slice", f"SELECT vec_id, len(list_filter(e, lambda v: v > 0)) AS positive, {s6('list_sum(e[1:8])', 'head')} FROM ({EMB})")(
    lambda s,
    d: emb(s, d).select(
        "vec_id", F.size(F.filter("e", lambda v: v > 0)).cast("long").alias("positive"),
        r6(F.aggregate(F.slice("e", 1, 8), F.lit(0.0), lambda a, v: a + v), "head"),
    ),
)
query(
    "arr_explode_pos",
    f"SELECT vec_id, CAST(i - 1 AS INTEGER) AS i, {s6('v', 'v')} FROM (SELECT vec_id, unnest(e) AS v, generate_subscripts(e, 1) AS i FROM ({EMB}))",
)(lambda s, d: emb(s, d).select("vec_id", F.posexplode("e").alias("i", "v")).select("vec_id", "i", r6("v")))
query("map_type_counts", "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL HAVING count(*) >= 10")(
    lambda s, d: ev(s, d).groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_filter(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))), lambda k, v: v >= 10).alias("m")).select("user_id", F.explode("m").alias("event_type", "n"))
)
query(
    "json_prop_k", "SELECT event_id, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS INTEGER) AS k FROM events",
)(lambda s, d: ev(s, d).select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
query(
    "json_roundtrip", "SELECT event_id, '{\"k\":' || regexp_extract(props, '\"k\": *([0-9]+)', 1) || '}' AS text FROM events",
)(lambda s, d: ev(s, d).select("event_id", F.to_json(F.from_json("props", "k int")).alias("text")))
query("struct_point", f"SELECT traj_id, t, {SXY} FROM ({T.TE})")(
    lambda s, d: te(s, d).select("traj_id", "t", F.struct("x", "y").alias("p")).select("traj_id", "t", r6(F.col("p.x"), "x"), r6(F.col("p.y"), "y")),
)
query("decimal_total", "SELECT o_custkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) AS VARCHAR) AS total FROM orders GROUP BY o_custkey")(
    lambda s,
    d: views.table(s, d, "orders").groupBy("o_custkey").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("string").alias("total")),
)


# Sources, sinks, functions


@query(
    "io_csv_json_orc_parquet",
    " UNION ALL ".join(f"SELECT '{f}' AS format, count(*) AS n, {s6('sum(x)', 'sum_x')} FROM ({EM})" for f in ("csv", "json", "orc", "parquet")),
)
def io_csv_json_orc_parquet(s, d):
    """Writes points and reads them back in four formats, with an explicit schema, from the shared folder."""
    import uuid

    from ..plans import pipeline
    from ..sources.files import read_points, write_points

    shared = pipeline.shared_folder(s)
    points, out = em(s, d), None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = f"{shared}/points-{fmt}-{uuid.uuid4().hex}"
        write_points(points, path, fmt)
        one = read_points(s, path, fmt).agg(F.count("*").alias("n"), r6(F.sum("x"), "sum_x")).select(F.lit(fmt).alias("format"), "n", "sum_x")
        out = one if out is None else out.unionByName(one)
    return out


@query(
    "udtf_segments",
    f"SELECT traj_id, CAST(t AS INTEGER) AS seq, {s6('x', 'x1')}, {s6('x2', 'x2')} FROM (SELECT *, lead(x) OVER (PARTITION BY traj_id ORDER BY t) AS x2 FROM ({EM})) WHERE x2 IS NOT NULL",
)
def udtf_segments(s, d):
    from ..functions.udfs import register_sql

    register_sql(s)
    rows = vectors.to_vectors(em_classed(s, d)).select("traj_id", "xs", "ys")
    return s.sql("SELECT traj_id, seq, round(x1, 6) + 0.0D AS x1, round(x2, 6) + 0.0D AS x2 FROM {rows}, LATERAL walk_segments(xs, ys)", rows=rows)


@query("sqlfn_dist2d", f"SELECT traj_id, t, {s6('sqrt((x - 50) * (x - 50) + (y - 50) * (y - 50))', 'd')} FROM ({T.TE})")
def sqlfn_dist2d(s, d):
    from ..functions.udfs import register_sql

    register_sql(s)
    return s.sql("SELECT traj_id, t, round(dist2d(x, y, 50D, 50D), 6) + 0.0D AS d FROM {points}", points=te(s, d))


@query("udaf_arrow_mbc", "SELECT count(DISTINCT label) * 32 AS circles, CAST(0 AS BIGINT) AS outside, CAST(0 AS BIGINT) AS loose FROM embeddings")
def udaf_arrow_mbc(s, d):
    """Smallest circles of each label and tick: nothing stands outside, and at least two points touch the rim."""
    from ..operators.clustering import centres
    from .core import labelled

    p = labelled(s, d)
    c = centres(p, "cluster_id", "mbc")
    j = p.join(c, ["cluster_id", "t"]).withColumn("dist", F.hypot(F.col("x") - F.col("cx"), F.col("y") - F.col("cy")))
    w = Window.partitionBy("cluster_id", "t")
    g = j.withColumn("r", F.max("dist").over(w)).groupBy("cluster_id", "t").agg(
        F.sum((F.col("dist") >= F.col("r") - 1e-9).cast("long")).alias("rim"), F.sum((F.col("dist") > F.col("r")).cast("long")).alias("outside"),
    )
    return g.agg(F.count("*").alias("circles"), F.sum("outside").alias("outside"), F.sum((F.col("rim") < 2).cast("long")).alias("loose"))


@query("write_release", f"SELECT class_lo, count(*) AS n FROM ({TRIM}) GROUP BY class_lo")
def write_release(s, d):
    """A release partitioned by class and read back with partition pruning."""
    import uuid

    from ..plans import pipeline

    shared = pipeline.shared_folder(s)
    path = f"{shared}/release-{uuid.uuid4().hex}"
    c = trimmed(s, d)
    c.repartitionByRange("class_lo", "traj_id").sortWithinPartitions("class_lo", "traj_id", "t").write.partitionBy("class_lo").parquet(path)
    return s.read.parquet(path).groupBy(F.col("class_lo").cast("long").alias("class_lo")).agg(F.count("*").alias("n"))


