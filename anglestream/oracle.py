"""SQL texts that the queries are held against, with the tables' own names."""

from __future__ import annotations

import math

THETA, THETA_RETAIL = math.radians(35), math.radians(30)
DAY = 86400

#: whole events table: user by event type
EVENTS = "SELECT user_id AS v, event_type AS d, CAST(count(*) AS DOUBLE) AS x FROM events GROUP BY 1, 2"
RETAIL = "SELECT o_custkey AS v, p_type AS d, CAST(count(*) AS DOUBLE) AS x FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2"
SUPPLY = "SELECT l_suppkey AS v, CAST(c_nationkey AS VARCHAR) AS d, CAST(count(*) AS DOUBLE) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2"


def tumbled(table: str, ts: str, days: int, start: int, columns: str, rest: str = "") -> str:
    """(w, <columns>): rows of a table with the end of their window of some days, in epoch seconds; start: offset of the grid in days."""
    day = f"CAST(epoch(date_trunc('day', {ts})) AS BIGINT) // {DAY}"
    return f"SELECT ((({day}) - {start}) // {days} * {days} + {days + start}) * {DAY} AS w, {columns} FROM {table} {rest}"


#: user by event type in windows of three days, from 2024-01-01 on; and the order of arrival there
FORUM = tumbled("events", "ts", 3, 1, "user_id AS v, event_type AS d, CAST(count(*) AS DOUBLE) AS x", "GROUP BY 1, 2, 3")
FORUM_ORDER = tumbled("events", "ts", 3, 1, "user_id AS v, min(ts) AS o", "GROUP BY 1, 2")


def sliding(days: int, columns: str) -> str:
    """Events in windows of some days that slide by one."""
    return f"SELECT CAST(epoch(date_trunc('day', ts) + INTERVAL 1 DAY + k * INTERVAL 1 DAY) AS BIGINT) AS w, {columns} FROM (SELECT *, unnest(generate_series(0, {days - 1})) AS k FROM events)"


WEEKS = sliding(7, "user_id AS v, event_type AS d, CAST(count(*) AS DOUBLE) AS x") + " GROUP BY 1, 2, 3"
#: user by the number in props, day by day: dimensions come and go
NUMBERS = "SELECT CAST(epoch(date_trunc('day', ts) + INTERVAL 1 DAY) AS BIGINT) AS w, user_id AS v, json_extract_string(props, '$.k') AS d, CAST(count(*) AS DOUBLE) AS x FROM events GROUP BY 1, 2, 3"


def angles(entries: str) -> str:
    """Common table expressions e, n, dots, pairs over (v, d, x): all pairs of one snapshot."""
    return f"""e AS MATERIALIZED ({entries}), n AS MATERIALIZED (SELECT v, sum(x * x) AS n2 FROM e GROUP BY v),
dots AS MATERIALIZED (SELECT a.v AS a, b.v AS b, sum(a.x * b.x) AS dot FROM e a JOIN e b USING (d) GROUP BY 1, 2),
pairs AS MATERIALIZED (SELECT p.v AS a, q.v AS b, coalesce(t.dot, 0) AS dot, p.n2 AS na, q.n2 AS nb,
  CASE WHEN coalesce(t.dot, 0) * coalesce(t.dot, 0) = p.n2 * q.n2 THEN 0.0 ELSE acos(least(1.0, coalesce(t.dot, 0) / sqrt(p.n2 * q.n2))) END AS angle
  FROM n p CROSS JOIN n q LEFT JOIN dots t ON t.a = p.v AND t.b = q.v)"""


def deltas(entries: str, step: int = DAY) -> str:
    """c, p, delta: entries of each window, those of the window before under its number, and what differs."""
    return f"""c AS ({entries}), p AS (SELECT w + {step} AS w, v, d, x FROM c WHERE w + {step} IN (SELECT w FROM c)),
delta AS (SELECT coalesce(p.w, c.w) AS w, coalesce(p.v, c.v) AS v, coalesce(p.d, c.d) AS d, p.x AS old_x, c.x AS new_x, CASE WHEN p.x IS NULL THEN 'add' WHEN c.x IS NULL THEN 'drop' ELSE 'change' END AS op
  FROM p FULL JOIN c ON p.w = c.w AND p.v = c.v AND p.d = c.d WHERE p.x IS DISTINCT FROM c.x)"""


def changed(column: str) -> str:
    """Values of a column that a window has and the one before has not (add), and the other way round (drop)."""
    return f"SELECT DISTINCT w, {column}, 'add' AS op FROM c ANTI JOIN p USING (w, {column}) UNION ALL SELECT DISTINCT w, {column}, 'drop' FROM p ANTI JOIN c USING (w, {column})"


def walk(method: str, theta: float, entries: str, order: str) -> str:
    """(window_id, vec_id, cluster_id) of exhaustive, fixed_ref or multi_ref, each window for itself: one vector after another, with the labels so far and
    the references (rank, cluster, reach) as lists. entries: (w, v, d, x), order: (w, v, o)."""
    t = repr(theta)
    opened = "[{'r': i, 'c': c, 'reach': CAST(0.0 AS DOUBLE)}]"
    near = "CAST(0 AS DOUBLE)" if method == "exhaustive" else "list_min(list_transform(list_filter(w.refs, lambda r: r.c = c), lambda r: round(e.a[r.r], 9)))"
    worth = "slack >= 0 AND len(list_filter(own, lambda q: q.s >= 0 AND q.a <= q.s - slack)) = 0"
    worth += " AND coalesce(list_sum(list_transform(list_filter(own, lambda q: q.s >= 0 AND q.a < q.s + slack AND q.a > slack - q.s), lambda q: q.s + slack - q.a)), 0) <= slack"
    promoted = f"WHEN {worth} THEN [{{'r': i, 'c': c, 'reach': far + 1e-12}}]" if method == "multi_ref" else ""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({entries}), o AS MATERIALIZED ({order}), n AS MATERIALIZED (SELECT w, v, sum(x * x) AS n2 FROM e GROUP BY w, v),
rank AS MATERIALIZED (SELECT n.w, n.v, n2, row_number() OVER (PARTITION BY n.w ORDER BY o.o, n.v) AS i FROM n JOIN o ON o.w = n.w AND o.v = n.v),
dots AS MATERIALIZED (SELECT a.w, a.v AS p, b.v AS q, sum(a.x * b.x) AS dot FROM e a JOIN e b ON a.w = b.w AND a.d = b.d GROUP BY 1, 2, 3),
each AS MATERIALIZED (SELECT p.w, p.i, p.v, list(CASE WHEN coalesce(dot, 0) * coalesce(dot, 0) = p.n2 * q.n2 THEN 0.0 ELSE acos(least(1.0, coalesce(dot, 0) / sqrt(p.n2 * q.n2))) END ORDER BY q.i) AS a
  FROM rank p JOIN rank q ON q.w = p.w LEFT JOIN dots t ON t.w = p.w AND t.p = p.v AND t.q = q.v GROUP BY 1, 2, 3),
walk(w, i, labels, refs, k) AS (
  SELECT DISTINCT w, CAST(0 AS BIGINT), CAST([] AS BIGINT[]), CAST([] AS STRUCT(r BIGINT, c BIGINT, reach DOUBLE)[]), CAST(0 AS BIGINT) FROM rank
  UNION ALL SELECT w, i, list_append(labels, c), list_concat(refs, CASE WHEN c = k THEN {opened} {promoted} ELSE [] END), greatest(k, c + 1) FROM (
    SELECT *, list_transform(list_filter(refs, lambda r: r.c = c), lambda r: {{'a': a[r.r], 's': {t} - r.reach}}) AS own, {t} - far AS slack FROM (
      SELECT w, i, a, labels, k, c, list_transform(refs, lambda r: {{'r': r.r, 'c': r.c, 'reach': CASE WHEN r.c = c THEN greatest(r.reach, a[r.r] + 1e-12) ELSE r.reach END}}) AS refs,
        coalesce(list_max(list_transform(list_filter(range(1, i), lambda j: labels[j] = c), lambda j: a[j])), 0.0) AS far FROM (
        SELECT *, coalesce(list_filter(list_sort(cands), lambda q: q.far <= {t})[1].c, k) AS c FROM (
          SELECT w.w, e.i, e.a, w.labels, w.refs, w.k, list_transform(range(0, w.k), lambda c: {{'near': {near}, 'c': c,
            'far': list_max(list_transform(list_filter(range(1, e.i), lambda j: w.labels[j] = c), lambda j: e.a[j]))}}) AS cands
          FROM walk w JOIN each e ON e.w = w.w AND e.i = w.i + 1))))),
ends AS (SELECT w, max_by(labels, i) AS labels FROM walk GROUP BY w)
SELECT e.w AS window_id, e.v AS vec_id, CAST(labels[e.i] AS BIGINT) AS cluster_id FROM each e JOIN ends USING (w)"""


def scored(assigned: str, entries: str) -> str:
    """Common table expressions g, cosines, s: assignment (window_id, vec_id, cluster_id), cosines of all pairs of a window, mean distances to clusters."""
    return f"""g AS MATERIALIZED (SELECT window_id AS w, vec_id AS v, cluster_id AS c FROM ({assigned})), f AS MATERIALIZED ({entries}),
m AS MATERIALIZED (SELECT w, v, sum(x * x) AS n2 FROM f GROUP BY w, v),
cosines AS MATERIALIZED (SELECT p.w, p.v AS a, q.v AS b, coalesce(t.dot, 0) / sqrt(p.n2 * q.n2) AS cosine FROM m p JOIN m q ON q.w = p.w AND q.v <> p.v
  LEFT JOIN (SELECT x.w, x.v AS a, y.v AS b, sum(x.x * y.x) AS dot FROM f x JOIN f y ON y.w = x.w AND y.d = x.d GROUP BY 1, 2, 3) t ON t.w = p.w AND t.a = p.v AND t.b = q.v),
met AS MATERIALIZED (SELECT z.w, a, x.c AS ca, y.c AS cb, cosine FROM cosines z JOIN g x ON x.w = z.w AND x.v = a JOIN g y ON y.w = z.w AND y.v = b),
s AS MATERIALIZED (SELECT w, a, ca, cb, avg(1 - cosine) AS dist FROM met GROUP BY 1, 2, 3, 4)"""


def score_rows(assigned: str, entries: str) -> str:
    """(window_id, silhouette, intra_sim, inter_sim, clusters, vectors), rounded."""
    return f"""WITH {scored(assigned, entries)},
t AS (SELECT w, a, max(dist) FILTER (ca = cb) AS own, coalesce(min(dist) FILTER (ca <> cb), 1.0) AS other FROM s GROUP BY 1, 2),
sil AS (SELECT w, round(avg(CASE WHEN own IS NULL THEN 0 ELSE (other - own) / greatest(own, other, 1e-300) END), 6) AS silhouette, count(*) AS vectors FROM t GROUP BY w),
intra AS (SELECT w, round(avg(m), 6) AS intra_sim FROM (SELECT w, ca, avg(cosine) AS m FROM met WHERE ca = cb GROUP BY 1, 2) GROUP BY w),
inter AS (SELECT w, round(avg(cosine), 6) AS inter_sim FROM met WHERE ca <> cb GROUP BY w), k AS (SELECT w, count(DISTINCT c) AS clusters FROM g GROUP BY w)
SELECT sil.w AS window_id, silhouette, intra_sim, inter_sim, clusters, vectors FROM sil LEFT JOIN intra USING (w) LEFT JOIN inter USING (w) JOIN k USING (w)"""
