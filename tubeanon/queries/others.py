"""Queries on the ways of anonymising that the method is compared with."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..baselines import kernels, simple, suppress
from ..operators import classes, clustering, kernel, translate, vectors
from ..sources import views
from . import sqltext as T
from .core import COLOC, EM60_SQL, SU_WHOLE, em, em_classed, embed60_release, su, su_whole, te
from .registry import fixture, query, r6, s6

SXY = f"{s6('x', 'x')}, {s6('y', 'y')}"
query(
    "pseudonymized", f"SELECT sha256('pepper' || CAST(traj_id AS VARCHAR)) AS pid, t, {SXY} FROM ({T.TE})",
)(lambda s, d: simple.pseudonymize(te(s, d), "pepper").select("pid", "t", r6("x"), r6("y")))


def linkage_sql(points: str, cell: float) -> str:
    return f"""SELECT CAST(count(*) FILTER (WHERE n = 1) AS BIGINT) AS uniques, CAST(sum(n) AS BIGINT) AS total, {s6('count(*) FILTER (WHERE n = 1) / CAST(sum(n) AS DOUBLE)', 'rate')} FROM (
SELECT floor(ax / {cell}), floor(ay / {cell}), floor(bx / {cell}), floor(by_ / {cell}), count(*) AS n FROM (
SELECT traj_id, arg_min(x, t) AS ax, arg_min(y, t) AS ay, arg_max(x, t) AS bx, arg_max(y, t) AS by_ FROM ({points}) GROUP BY traj_id) GROUP BY ALL)"""


query("linkage_raw", linkage_sql(T.TE, 25.0))(lambda s, d: simple.linkage_rate(te(s, d), 25.0).select("uniques", "total", r6("rate")))
fixture("linkage_release_60", EM60_SQL(linkage_sql("SELECT * FROM published", 0.05)))(
    lambda s, d: simple.linkage_rate(embed60_release(s, d).published, 0.05).select("uniques", "total", r6("rate")),
)


def linkage_to_directory(points, s, d):
    """The directory has each user's mean position on the raw reports: an outside source on the same people."""
    raw = views.events_raw(s, d)
    places = raw.groupBy(F.col("traj_id").alias("place_id")).agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    return simple.linkage_to_directory(points, places, 2.0)


def directory_sql(points: str) -> str:
    return f"""WITH homes AS (SELECT traj_id, floor(avg(x) / 2.0) AS gx, floor(avg(y) / 2.0) AS gy FROM ({points}) GROUP BY traj_id),
places AS (SELECT traj_id AS place_id, floor(avg(x) / 2.0) AS gx, floor(avg(y) / 2.0) AS gy FROM ({T.RAW['traj_events']}) GROUP BY traj_id),
known AS (SELECT gx, gy, min(place_id) AS place_id FROM places GROUP BY gx, gy HAVING count(*) = 1)
SELECT count(place_id) AS linked, count(*) FILTER (WHERE place_id = traj_id) AS correct, count(*) AS total FROM homes LEFT JOIN known USING (gx, gy)"""


#: The same traces by pseudonym; and pulled by a fixed grouping into tubes, which keeps most of them from being found.
query("linkage_directory_raw", directory_sql(T.RAW["traj_events"]))(lambda s, d: linkage_to_directory(views.events_raw(s, d), s, d))
PULLED_TE = T.pull(T.TE, f"SELECT DISTINCT traj_id, traj_id % 10 AS cluster_id FROM ({T.TE})", "10::DOUBLE / 2")


@query("linkage_directory_release", directory_sql(PULLED_TE))
def linkage_directory_release(s, d):
    points = te(s, d)
    groups = points.select("traj_id").distinct().withColumn("cluster_id", F.col("traj_id") % 10)
    return linkage_to_directory(translate.pull_into_tube(points, groups, 10.0), s, d)


# Suppression


def em_vectors(s, d, below=None):
    return vectors.to_vectors(em_classed(s, d, below))


_CORE = f"""WITH RECURSIVE pairs AS MATERIALIZED ({COLOC.replace('0.35', '0.4')}), e AS MATERIALIZED (SELECT a, b FROM pairs UNION ALL SELECT b, a FROM pairs),
core AS (SELECT 0 AS n, (SELECT list(DISTINCT a) FROM e) AS alive, -1 AS was
  UNION ALL SELECT n + 1, (SELECT coalesce(list(a), CAST([] AS BIGINT[])) FROM (SELECT a FROM e WHERE list_contains(alive, a) AND list_contains(alive, b) GROUP BY a HAVING count(*) >= 3)), len(alive) FROM core WHERE len(alive) <> was),
kept AS (SELECT unnest(alive) AS traj_id FROM core WHERE n = (SELECT max(n) FROM core))"""
query("suppress_degree", f"{_CORE} SELECT traj_id FROM kept")(lambda s, d: suppress.suppress_only(em_vectors(s, d), 4, 0.4, "degree"))
query(
    "suppress_disk",
    f"""WITH near AS (SELECT a, b FROM ({COLOC})), e AS (SELECT a, b FROM near UNION ALL SELECT b, a FROM near), f AS (SELECT a FROM e GROUP BY a HAVING count(*) >= 3)
SELECT a AS traj_id FROM f UNION SELECT b FROM e WHERE a IN (SELECT a FROM f)""",
)(lambda s, d: suppress.suppress_only(em_vectors(s, d), 4, 0.7, "disk"))
query(
    "suppress_exact",
    f"""{_CORE}, g AS MATERIALIZED (SELECT a, b FROM e WHERE a IN (SELECT traj_id FROM kept) AND b IN (SELECT traj_id FROM kept)),
quads AS (SELECT x.a AS p, x.b AS q, y.b AS r, z.b AS s FROM g x JOIN g y ON y.a = x.a AND y.b > x.b JOIN g xy ON xy.a = x.b AND xy.b = y.b JOIN g z ON z.a = x.a AND z.b > y.b JOIN g xz ON xz.a = x.b AND xz.b = z.b JOIN g yz ON yz.a = y.b AND yz.b = z.b)
SELECT DISTINCT p AS traj_id FROM quads""",
)(lambda s, d: suppress.suppress_only(em_vectors(s, d), 4, 0.4, "exact"))


# Generalisation


def grid_sql(g: float) -> str:
    return f"""SELECT {g}::DOUBLE AS g, count(*) AS groups, CAST(coalesce(sum(n) FILTER (WHERE n >= 3), 0) AS BIGINT) AS safe FROM (SELECT trace, count(*) AS n FROM (
SELECT traj_id, list((CAST(floor(x / {g}) AS BIGINT), CAST(floor(y / {g}) AS BIGINT)) ORDER BY t) AS trace FROM ({SU_WHOLE}) GROUP BY traj_id) GROUP BY trace)"""


for _g in (10.0, 40.0, 160.0):
    query(f"grid_cells_{int(_g)}", grid_sql(_g))(partial(lambda g, s, d: simple.grid_safe(su_whole(s, d), g, 3), _g))


@query("grid_k_safe", "SELECT CAST(0 AS BIGINT) AS unsafe")
def grid_k_safe(s, d):
    """After doubling the cell as often as needed, nobody is in a group below k."""
    points = su_whole(s, d)
    g, _ = simple.generalize_grid(points, 3, 5.0)
    return simple.grid_groups(points, g).agg(F.sum((F.col("n") < 3).cast("long")).alias("unsafe"))


SU_CLASSES = T.trim(T.SU, 12)


@query(
    "grid_by_class",
    f"""WITH p AS ({SU_CLASSES}), g AS (SELECT 5.0::DOUBLE * power(2, i) AS g FROM range(0, 12) t(i)),
traces AS (SELECT class_lo, class_hi, g, traj_id, list((CAST(floor(x / g) AS BIGINT), CAST(floor(y / g) AS BIGINT)) ORDER BY t) AS trace FROM p CROSS JOIN g GROUP BY class_lo, class_hi, g, traj_id),
least AS (SELECT class_lo, class_hi, g, min(n) AS n FROM (SELECT class_lo, class_hi, g, trace, count(*) AS n FROM traces GROUP BY ALL) GROUP BY class_lo, class_hi, g)
SELECT class_lo, class_hi, min(g) AS g FROM least WHERE n >= 3 GROUP BY class_lo, class_hi""",
)
def grid_by_class(s, d):
    """Each class of suppliers has its own cell, the least that makes every member safe."""
    return simple.generalize_grid_by_class(classes.trim_to_period(su(s, d), 12), 3, 5.0)[0]


query("prefix_mask", "SELECT rpad(substr(c_name, 1, 15), greatest(length(c_name), 15)::INT, '*') AS masked, count(*) AS n, count(*) >= 5 AS ok FROM customer GROUP BY 1")(
    lambda s, d: simple.is_k_anonymous(views.table(s, d, "customer").select(simple.generalize_prefix("c_name", 15).alias("masked")), ["masked"], 5)
)


def customer_places(s, d):
    c, n, r = (views.table(s, d, t) for t in ("customer", "nation", "region"))
    j = c.join(F.broadcast(n.select("n_nationkey", "n_name", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.join(
        F.broadcast(r.select("r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"),
    ).select("c_custkey", "c_name", "c_mktsegment", "n_name", "r_name")


@query(
    "hierarchy_region",
    """WITH p AS (SELECT c_mktsegment, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
fine AS (SELECT min(n) >= 8 AS ok FROM (SELECT count(*) AS n FROM p GROUP BY n_name, c_mktsegment)), mid AS (SELECT min(n) >= 8 AS ok FROM (SELECT count(*) AS n FROM p GROUP BY r_name, c_mktsegment)),
level AS (SELECT CASE WHEN (SELECT ok FROM fine) THEN 0 WHEN (SELECT ok FROM mid) THEN 1 ELSE 2 END AS level)
SELECT CAST(level AS INTEGER) AS level, place, segment, n FROM level CROSS JOIN (
  SELECT 0 AS l, n_name AS place, c_mktsegment AS segment, count(*) AS n FROM p GROUP BY ALL UNION ALL SELECT 1, r_name, c_mktsegment, count(*) FROM p GROUP BY ALL UNION ALL SELECT 2, r_name, '*', count(*) FROM p GROUP BY ALL) WHERE l = level""",
)
def hierarchy_region(s, d):
    p = customer_places(s, d).withColumn("any", F.lit("*"))
    level, groups = simple.generalize_hierarchy(p, [["n_name", "c_mktsegment"], ["r_name", "c_mktsegment"], ["r_name", "any"]], 8)
    place, segment = groups.columns[0], groups.columns[1]
    return groups.select(F.lit(level).alias("level"), F.col(place).alias("place"), F.col(segment).alias("segment"), "n")


@query("median_cut", "SELECT CAST(0 AS BIGINT) AS small_parts, count(*) AS rows FROM embeddings")
def median_cut(s, d):
    parts = kernels.median_cut(em_vectors(s, d), 5)
    return parts.agg(F.sum((F.col("n") < 5).cast("long")).alias("small_parts"), F.count("*").alias("rows"))


@fixture("median_cut_split_60", "SELECT CAST(2 AS BIGINT) AS parts, CAST(30 AS BIGINT) AS least, CAST(60 AS BIGINT) AS rows")
def median_cut_split(s, d):
    """60 vectors and k = 30: one cut into two halves, whatever the attribute."""
    sizes = kernels.median_cut(em_vectors(s, d, 60), 30).groupBy("part").agg(F.count("*").alias("n"))
    return sizes.agg(F.count("*").alias("parts"), F.min("n").alias("least"), F.sum("n").alias("rows"))


@query("median_cut_share")
def median_cut_share(s, d):
    """How much of the data ends as the whole domain, at shares of it: the collapse of generalisation on many attributes."""
    v = vectors.to_vectors(classes.trim_to_period(te(s, d), 24))
    out = None
    for name, rows in (("traj_events", v), ("traj_embed", em_vectors(s, d))):
        for share in (1.0, 0.9, 0.5):
            one = kernels.wide_share(rows, 5, share).select(
                F.lit(name).alias("view"), F.lit(share).alias("share"), "points", (F.col("wide") / F.col("points")).alias("rate"),
            )
            out = one if out is None else out.unionByName(one)
    return out


# Condensation and other clusterings


@query("condense_groups", "SELECT CAST(count(*) // 5 AS BIGINT) AS groups, count(*) AS rows, CAST(0 AS BIGINT) AS small, CAST(0 AS BIGINT) AS off_mean FROM embeddings")
def condense_groups(s, d):
    g = kernels.group_report(em_vectors(s, d), 5)
    return g.agg(
        F.count("*").alias("groups"), F.sum("size").alias("rows"), F.sum((F.col("size") < 5).cast("long")).alias("small"),
        F.sum((F.col("mean_error") > 1e-9).cast("long")).alias("off_mean"),
    )


@query("condensed_points", "SELECT count(*) * 32 AS points, count(*) AS fakes FROM embeddings")
def condensed_points(s, d):
    c = kernels.condense(em_vectors(s, d), 5)
    return c.agg(F.sum(F.size("xs")).alias("points"), F.count("*").alias("fakes"))


SCHEMES = {
    "random": partial(kernel.random_groups, seed=7), "kmember": kernel.k_member, "balanced": kernel.balanced_kmeans, "bisect": kernel.bisecting,
    "greedy": lambda X, k: kernel.greedy_plain(X, k).cluster,
}


def scheme_query(scheme, windowed, s, d):
    a = clustering.cluster_with(em_vectors(s, d), scheme, 4)
    sizes = a.groupBy("cluster_id").agg(F.count("*").alias("n"))
    return sizes.agg(
        F.count_if(F.col("n") < 4).alias("small_sets"), F.sum("n").alias("rows"),
        (F.count_if(F.col("n") > 7) if windowed else F.lit(0)).cast("long").alias("large_sets"),
    )


for _name, _scheme in SCHEMES.items():
    # All but the plain greedy sweep, whose leftovers join any set, keep sizes from k to 2k-1.
    query(
        f"scheme_{_name}", "SELECT CAST(0 AS BIGINT) AS small_sets, count(*) AS rows, CAST(0 AS BIGINT) AS large_sets FROM embeddings",
    )(partial(scheme_query, _scheme, _name != "greedy"))

query(
    "relational_k", "SELECT p_brand, p_type, count(*) AS n, count(*) >= 10 AS ok FROM part GROUP BY ALL",
)(lambda s, d: simple.is_k_anonymous(views.table(s, d, "part"), ["p_brand", "p_type"], 10))
query(
    "relational_k_customer", "SELECT c_nationkey, c_mktsegment, count(*) AS n, count(*) >= 10 AS ok FROM customer GROUP BY ALL",
)(lambda s, d: simple.is_k_anonymous(views.table(s, d, "customer"), ["c_nationkey", "c_mktsegment"], 10))


@query("cluster_diversity", "SELECT user_id % 10 AS grp, count(DISTINCT event_type) AS types FROM events GROUP BY ALL")
def cluster_diversity(s, d):
    e = views.table(s, d, "events").select(F.col("user_id").alias("traj_id"), "event_type")
    a = e.select("traj_id").distinct().withColumn("cluster_id", F.col("traj_id") % 10)
    return simple.diversity(a, e).select(F.col("cluster_id").alias("grp"), F.col("values").alias("types"))
