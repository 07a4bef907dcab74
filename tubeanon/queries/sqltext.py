"""SQL of the views and of the method, in DuckDB's dialect, for side-by-side checks."""

from __future__ import annotations

RAW = {
    "traj_events": "SELECT user_id AS traj_id, CAST(epoch_us(ts) AS DOUBLE) / 3.6e9 - 473352 AS h, value AS x, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS DOUBLE) AS y FROM events",
}
RAW["traj_events_week"] = f"SELECT traj_id * 8 + CAST(floor(h / 168) AS BIGINT) AS traj_id, h, x, y FROM ({RAW['traj_events']})"
RAW["walk_events"] = (
    "SELECT traj_id, h, CAST(sum(CAST(round((x - 50) * 100) AS BIGINT)) OVER w AS BIGINT) / 1e2 AS x, CAST(sum(CAST(2 * y - 99 AS BIGINT)) OVER w AS BIGINT) / 2e0 AS y "
    f"FROM ({RAW['traj_events']}) WINDOW w AS (PARTITION BY traj_id ORDER BY h ROWS UNBOUNDED PRECEDING)"
)


def embed(below: int | None = None) -> str:
    where = f" WHERE vec_id < {below}" if below is not None else ""
    return f"SELECT vec_id AS traj_id, CAST(i AS BIGINT) AS t, CAST(embedding[2 * i + 1] AS DOUBLE) AS x, CAST(embedding[2 * i + 2] AS DOUBLE) AS y FROM (SELECT vec_id, embedding, unnest(range(0, 32)) AS i FROM embeddings{where})"


def supplier(below: int | None = None) -> str:
    where = f" WHERE l_suppkey < {below}" if below is not None else ""
    return (
        "SELECT l_suppkey AS traj_id, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS BIGINT) AS t, CAST(sum(CAST(l_quantity AS BIGINT)) AS DOUBLE) / count(*) AS x, "
        f"1e1 * CAST(sum(CAST(round(l_discount * 100) AS BIGINT)) AS DOUBLE) / count(*) AS y FROM lineitem{where} GROUP BY ALL"
    )


CUSTOMER = "SELECT o_custkey AS traj_id, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS t, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS DOUBLE) / count(*) / 1e5 AS x, CAST(count(*) AS DOUBLE) AS y FROM orders GROUP BY ALL"


def conv(shift: int = 0) -> str:
    return f"SELECT conv_id AS traj_id, turn + {shift} AS t, CAST(length(text) AS DOUBLE) AS x, CAST(len(string_split(text, ' ')) AS DOUBLE) AS y FROM conversations"


def as_raw(points: str) -> str:
    return f"SELECT traj_id, CAST(t AS DOUBLE) AS h, x, y FROM ({points})"


def segs(raw: str) -> str:
    return f"SELECT *, lead(h) OVER w AS h2, lead(x) OVER w AS x2, lead(y) OVER w AS y2 FROM ({raw}) WINDOW w AS (PARTITION BY traj_id ORDER BY h)"


def grid(raw: str) -> str:
    return (
        f"SELECT traj_id, t, x + (x2 - x) * (t - h) / (h2 - h) AS x, y + (y2 - y) * (t - h) / (h2 - h) AS y FROM (SELECT *, unnest(range(CAST(ceil(h) AS BIGINT), CAST(ceil(h2) AS BIGINT))) AS t FROM ({segs(raw)}) WHERE h2 IS NOT NULL) "
        f"UNION ALL SELECT traj_id, CAST(h AS BIGINT) AS t, x, y FROM ({segs(raw)}) WHERE h2 IS NULL AND h = floor(h)"
    )


TE, TW, WK = (grid(RAW[v]) for v in ("traj_events", "traj_events_week", "walk_events"))
SU = grid(as_raw(supplier()))
CU = grid(as_raw(CUSTOMER))


def trim(points: str, pi: int, occurring: bool = False) -> str:
    if occurring:
        bounds = f"min(t) FILTER (WHERE t % {pi} = 0) OVER w AS class_lo, max(t) FILTER (WHERE t % {pi} = 0) OVER w AS class_hi"
    else:
        bounds = f"CAST(ceil(min(t) OVER w / {pi}.0) * {pi} AS BIGINT) AS class_lo, CAST(floor(max(t) OVER w / {pi}.0) * {pi} AS BIGINT) AS class_hi"
    return f"SELECT * FROM (SELECT *, {bounds} FROM ({points}) WINDOW w AS (PARTITION BY traj_id)) WHERE class_lo <= class_hi AND t BETWEEN class_lo AND class_hi"


def vectors(points: str) -> str:
    """One row for each trajectory: its coordinates, x then y at each tick."""
    return f"SELECT traj_id, list(x ORDER BY t) AS xs, list(y ORDER BY t) AS ys FROM ({points}) GROUP BY traj_id"


def distances(points: str) -> str:
    """(i, j, w) of all pairs, and from the mean as i = -1."""
    return (
        f"SELECT a.traj_id AS i, b.traj_id AS j, sqrt(sum((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS w FROM ({points}) a JOIN ({points}) b ON a.t = b.t GROUP BY ALL "
        f"UNION ALL SELECT -1, b.traj_id, sqrt(sum((m.x - b.x) * (m.x - b.x) + (m.y - b.y) * (m.y - b.y))) FROM (SELECT t, avg(x) AS x, avg(y) AS y FROM ({points}) GROUP BY t) m JOIN ({points}) b ON m.t = b.t GROUP BY b.traj_id"
    )


def greedy(points: str, k: int, radii: str, quota: int) -> str:
    """CTEs `assignment` (traj_id, cluster_id, role, dist, radius, pass): the first of the caps (p, radius) in `radii` whose trash meets the quota.

    All caps are swept side by side in one recursion; a step takes the farthest active object of each sweep.
    """
    return f"""
d AS MATERIALIZED ({distances(points)}),
ids AS (SELECT DISTINCT j FROM d),
caps AS ({radii}),
step AS (
  SELECT p, radius, 0 AS n, CAST(-1 AS BIGINT) AS last, (SELECT list(j) FROM ids) AS active, CAST([] AS BIGINT[]) AS done, false AS ok, CAST([] AS BIGINT[]) AS nb FROM caps
  UNION ALL
  SELECT p, radius, n + 1, cand, CASE WHEN fit THEN list_filter(active, lambda v: v <> cand AND NOT list_contains(near, v)) ELSE list_filter(active, lambda v: v <> cand) END,
         CASE WHEN fit THEN list_concat(done, list_append(near, cand)) ELSE done END, fit, near
  FROM (
    SELECT *, len(near) = {k - 1} AND coalesce((SELECT max(w) FROM d WHERE i = cand AND list_contains(near, j)), 0) <= radius AS fit
    FROM (
      SELECT *, coalesce((SELECT list(j ORDER BY w, j) FROM d WHERE i = cand AND j <> cand AND NOT list_contains(done, j))[1:{k - 1}], CAST([] AS BIGINT[])) AS near
      FROM (
        SELECT *, (SELECT arg_max(j, (w, -j)) FROM d WHERE i = last AND list_contains(active, j)) AS cand FROM step WHERE len(active) > 0)))),
pivots AS (SELECT p, radius, last AS pv, nb FROM step WHERE ok),
members AS (SELECT p, pv, unnest(list_append(nb, pv)) AS traj_id FROM pivots),
left_over AS (SELECT c.p, c.radius, ids.j AS traj_id FROM caps c CROSS JOIN ids WHERE NOT EXISTS (SELECT 1 FROM members m WHERE m.p = c.p AND m.traj_id = ids.j)),
nearest AS (SELECT l.p, l.radius, l.traj_id, arg_min(v.pv, (d.w, v.pv)) AS pv, min(d.w) AS w FROM left_over l LEFT JOIN pivots v ON v.p = l.p LEFT JOIN d ON d.i = v.pv AND d.j = l.traj_id GROUP BY ALL),
placed AS (
  SELECT m.p, c.radius, m.traj_id, m.pv AS cluster_id, CASE WHEN m.traj_id = m.pv THEN 'pivot' ELSE 'member' END AS role FROM members m JOIN caps c ON c.p = m.p
  UNION ALL
  SELECT p, radius, traj_id, CASE WHEN w <= radius THEN pv END, CASE WHEN w <= radius THEN 'attached' ELSE 'outlier' END FROM nearest),
chosen AS (SELECT min(p) AS p FROM (SELECT p, count(*) FILTER (WHERE role = 'outlier') AS trash FROM placed GROUP BY p) WHERE trash <= {quota}),
assignment AS (
  SELECT q.traj_id, q.cluster_id, q.role, CAST(d.w AS DOUBLE) AS dist, q.radius, CAST(q.p AS INTEGER) AS pass
  FROM placed q JOIN chosen c ON q.p = c.p LEFT JOIN d ON d.i = q.cluster_id AND d.j = q.traj_id)"""


def caps(points: str, factor: float, most: int, frac: float = 0.005, scope: str | None = None) -> str:
    """(p, radius): the growing caps from frac of the half-diagonal, multiplied step by step as the method does."""
    box = f"SELECT sqrt((max(x) - min(x)) * (max(x) - min(x)) + (max(y) - min(y)) * (max(y) - min(y))) / 2 * {frac} AS r FROM ({scope or points})"
    return f"SELECT CAST(i AS INTEGER) AS p, list_reduce(list_concat([r], list_transform(range(1, i), lambda z: CAST({factor} AS DOUBLE))), lambda a, b: a * b) AS radius FROM ({box}) CROSS JOIN (SELECT unnest(range(1, {most + 1})) AS i)"


def pull(points: str, assignment: str, half: str) -> str:
    """Published points of a grouping (traj_id, cluster_id) with the given half width (an expression; `delta` of the row is allowed)."""
    return (
        f"SELECT traj_id, t, CASE WHEN d <= h THEN x ELSE cx + (x - cx) * h / d END AS x, CASE WHEN d <= h THEN y ELSE cy + (y - cy) * h / d END AS y FROM ("
        f"SELECT *, sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) AS d FROM (SELECT p.traj_id, p.t, p.x, p.y, avg(x) OVER w AS cx, avg(y) OVER w AS cy, {half} AS h "
        f"FROM ({points}) p JOIN ({assignment}) a ON p.traj_id = a.traj_id AND a.cluster_id IS NOT NULL WINDOW w AS (PARTITION BY a.cluster_id, p.t)))"
    )


def regions(points: str, n: int, rmin: float, rmax: float, dmin: int, dmax: int) -> str:
    return f"""SELECT qid, x0 + w * (CAST((qid * 7919 + 13) % 1009 AS DOUBLE) / 1009) AS cx, y0 + h * (CAST((qid * 6007 + 5) % 997 AS DOUBLE) / 997) AS cy,
  half_d * ({rmin}::DOUBLE + {rmax - rmin}::DOUBLE * (CAST((qid * 389 + 3) % 101 AS DOUBLE) / 101)) AS r,
  t0 + (qid * 131 + 7) % greatest(t1 - t0 - {dmax}, 1) AS tb, t0 + (qid * 131 + 7) % greatest(t1 - t0 - {dmax}, 1) + {dmin} + qid % {dmax - dmin + 1} AS te
FROM (SELECT unnest(range(0, {n})) AS qid) CROSS JOIN (
  SELECT min(x) AS x0, min(y) AS y0, max(x) - min(x) AS w, max(y) - min(y) AS h, sqrt((max(x) - min(x)) * (max(x) - min(x)) + (max(y) - min(y)) * (max(y) - min(y))) / 2 AS half_d, min(t) AS t0, max(t) AS t1 FROM ({points}))"""


def motion(points: str, regs: str, ticks: bool = False) -> str:
    """(qid, traj_id, r, dmin, dmax, covers), as the package defines them."""
    if ticks:
        return f"""SELECT qid, traj_id, any_value(r) AS r, sqrt(min((x - cx) * (x - cx) + (y - cy) * (y - cy))) AS dmin, sqrt(max((x - cx) * (x - cx) + (y - cy) * (y - cy))) AS dmax,
  min(t) <= any_value(tb) AND max(t) >= any_value(te) AS covers FROM ({points}) p JOIN ({regs}) g ON p.t BETWEEN g.tb AND g.te GROUP BY qid, traj_id"""
    return f"""SELECT qid, traj_id, any_value(r) AS r, sqrt(min(near)) AS dmin, sqrt(max(far)) AS dmax, min(a) <= any_value(tb) AND max(b) >= any_value(te) AND sum(b - a) >= any_value(te - tb) AS covers
FROM (SELECT *, (ax + s * (bx - ax) - cx) * (ax + s * (bx - ax) - cx) + (ay + s * (by_ - ay) - cy) * (ay + s * (by_ - ay) - cy) AS near,
        greatest((ax - cx) * (ax - cx) + (ay - cy) * (ay - cy), (bx - cx) * (bx - cx) + (by_ - cy) * (by_ - cy)) AS far
  FROM (SELECT *, CASE WHEN (bx - ax) * (bx - ax) + (by_ - ay) * (by_ - ay) > 0 THEN greatest(0.0, least(1.0, ((cx - ax) * (bx - ax) + (cy - ay) * (by_ - ay)) / ((bx - ax) * (bx - ax) + (by_ - ay) * (by_ - ay)))) ELSE 0.0 END AS s
    FROM (SELECT *, x + (x2 - x) * (a - t) / (t2 - t) AS ax, y + (y2 - y) * (a - t) / (t2 - t) AS ay, x + (x2 - x) * (b - t) / (t2 - t) AS bx, y + (y2 - y) * (b - t) / (t2 - t) AS by_
      FROM (SELECT *, CAST(greatest(t, tb) AS DOUBLE) AS a, CAST(least(t2, te) AS DOUBLE) AS b
        FROM (SELECT *, lead(t) OVER w AS t2, lead(x) OVER w AS x2, lead(y) OVER w AS y2 FROM ({points}) WINDOW w AS (PARTITION BY traj_id ORDER BY t)) p JOIN ({regs}) g ON p.t2 IS NOT NULL AND p.t <= g.te AND p.t2 >= g.tb))))
GROUP BY qid, traj_id"""


def count_where(motion_sql: str, regs: str, condition: str) -> str:
    return f"SELECT g.qid, count(m.traj_id) AS n FROM ({regs}) g LEFT JOIN (SELECT * FROM ({motion_sql}) WHERE {condition}) m ON m.qid = g.qid GROUP BY g.qid"
