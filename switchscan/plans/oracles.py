"""DuckDB text of the methods, built from parameters: an independent twin of the Spark code."""

from __future__ import annotations

from switchscan.config import DetectorConfig


def features(samples: str, size: int = 1000, window: str | None = None, where: str = "", divisor: str = "n") -> str:
    w = window or f"i // {size}"
    return f"""SELECT meter_id, w, n, svc / {divisor} AS p, sqrt(svv / {divisor}) * sqrt(scc / {divisor}) AS s,
 sqrt(greatest(sqrt(svv / {divisor}) * sqrt(scc / {divisor}) * (sqrt(svv / {divisor}) * sqrt(scc / {divisor})) - (svc / {divisor}) * (svc / {divisor}), 0)) AS q
 FROM (SELECT meter_id, {w} AS w, count(*) AS n, sum(v * c) AS svc, sum(v * v) AS svv, sum(c * c) AS scc FROM ({samples}) GROUP BY ALL) {where}"""


def published(feature_sql: str, cols: str = "p, s, q") -> str:
    return f"SELECT meter_id, w, n, {', '.join(f'round({c}, 6) AS {c}' for c in cols.split(', '))} FROM ({feature_sql})"


#: Points of the segments that are clustered; the streams switch before W2 is longer (checked).
LENGTH = 40


def detector(feature_sql: str, cfg: DetectorConfig, tail: str, length: int = LENGTH) -> str:
    """``tail`` reads from ``walk`` (meter_id, b, a, ev, sec) joined to ``pt`` (meter_id, o, w): one row a window.

    Segments of at most ``length`` + 1 points are clustered all at once; the last
    step follows the true beginning of W2 from window to window, and fails if W2
    ever holds more. So W2 is bounded by ``cfg.max_w2`` alone.
    """
    length = min(length, cfg.max_w2)
    x = [f"{c} / {cfg.scale}" for c in cfg.features]
    xs = ", ".join(f"{e} AS x{i}" for i, e in enumerate(x))
    diff = [f"(m.x{i} - n.x{i})" for i in range(len(x))]
    near = " + ".join(f"abs{d}" for d in diff) + f" <= {cfg.eps}" if cfg.metric == "cityblock" else " + ".join(f"{d} * {d}" for d in diff) + f" <= {cfg.eps * cfg.eps}"
    overlap = "" if cfg.same_event == "any" else " AND last1 + 1 <= lag(first2) OVER o AND lag(last1) OVER o + 1 <= first2"
    reported = "last_value(row(a, last1, first2)) OVER (PARTITION BY meter_id, b, isle ORDER BY a ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)" if cfg.backward else "row(a, last1, first2)"
    after = "r.first2" if cfg.after_event == "keep_post" else "k.b + 1"
    place = {"transition_start": "r.last1 + 1", "midpoint": "(r.last1 + 1 + r.first2) // 2", "post_start": "r.first2"}[cfg.event_pos]
    return f"""WITH RECURSIVE pt AS MATERIALIZED (SELECT meter_id, w, row_number() OVER (PARTITION BY meter_id ORDER BY w) - 1 AS o, {xs} FROM ({feature_sql}) WHERE p IS NOT NULL),
seg AS MATERIALIZED (SELECT m.meter_id, m.o AS a, n.o AS b FROM pt m JOIN pt n ON m.meter_id = n.meter_id AND n.o BETWEEN m.o AND m.o + {length}),
nb AS MATERIALIZED (SELECT m.meter_id, m.o AS i, n.o AS j FROM pt m JOIN pt n ON m.meter_id = n.meter_id AND n.o BETWEEN m.o - {length} AND m.o + {length} WHERE {near}),
core AS MATERIALIZED (SELECT seg.meter_id, a, b, i FROM seg JOIN nb ON seg.meter_id = nb.meter_id AND i BETWEEN a AND b AND j BETWEEN a AND b GROUP BY ALL HAVING count(*) >= {cfg.min_pts}),
head AS MATERIALIZED (SELECT c.meter_id, c.a, c.b, c.i FROM core c JOIN nb ON nb.meter_id = c.meter_id AND nb.i = c.i AND nb.j <= c.i
 JOIN core d ON d.meter_id = c.meter_id AND d.a = c.a AND d.b = c.b AND d.i = nb.j GROUP BY ALL HAVING min(nb.j) = c.i),
grow(meter_id, a, b, k, i) AS (SELECT meter_id, a, b, i, i FROM head UNION
 SELECT g.meter_id, g.a, g.b, g.k, c.i FROM grow g JOIN nb ON nb.meter_id = g.meter_id AND nb.i = g.i AND nb.j > g.k JOIN core c ON c.meter_id = g.meter_id AND c.a = g.a AND c.b = g.b AND c.i = nb.j),
named AS MATERIALIZED (SELECT meter_id, a, b, i, min(k) AS k FROM grow GROUP BY ALL),
member AS (SELECT * FROM named UNION ALL
 SELECT s.meter_id, s.a, s.b, nb.i, min(c.k) FROM seg s JOIN nb ON nb.meter_id = s.meter_id AND nb.i BETWEEN s.a AND s.b
 JOIN named c ON c.meter_id = s.meter_id AND c.a = s.a AND c.b = s.b AND c.i = nb.j
 WHERE NOT EXISTS (SELECT 1 FROM core x WHERE x.meter_id = s.meter_id AND x.a = s.a AND x.b = s.b AND x.i = nb.i) GROUP BY ALL),
cl AS MATERIALIZED (SELECT meter_id, a, b, k, min(i) AS f, max(i) AS l, count(*) AS n FROM member GROUP BY ALL HAVING count(*) >= {1 - cfg.temp_eps} * (max(i) - min(i) + 1)),
det AS MATERIALIZED (SELECT meter_id, a, b, last1, first2 FROM (SELECT u.meter_id, u.a, u.b, u.k AS k1, v.k AS k2, u.l AS last1, v.f AS first2, (u.l - u.a + 1 - u.n) + (u.b - v.f + 1 - v.n) AS loss
 FROM cl u JOIN cl v ON u.meter_id = v.meter_id AND u.a = v.a AND u.b = v.b AND u.l < v.f) WHERE loss < {cfg.loss_threshold}
 QUALIFY row_number() OVER (PARTITION BY meter_id, a, b ORDER BY loss, k1, k2) = 1),
runs AS (SELECT *, sum(fresh) OVER (PARTITION BY meter_id, b ORDER BY a) AS isle FROM (SELECT *, CASE WHEN a = lag(a) OVER o + 1{overlap} THEN 0 ELSE 1 END AS fresh FROM det WINDOW o AS (PARTITION BY meter_id, b ORDER BY a))),
rep AS MATERIALIZED (SELECT meter_id, b, a, r[1] AS sec, r[2] AS last1, r[3] AS first2 FROM (SELECT meter_id, b, a, struct_extract_at({reported}, 1) AS r1, {reported} AS r0 FROM runs) , LATERAL (SELECT [struct_extract_at(r0, 1), struct_extract_at(r0, 2), struct_extract_at(r0, 3)] AS r)),
top AS (SELECT meter_id, max(o) AS n FROM pt GROUP BY meter_id),
walk(meter_id, b, a, ev, sec, nxt) AS (SELECT meter_id, CAST(-1 AS BIGINT), CAST(0 AS BIGINT), CAST(NULL AS BIGINT), CAST(NULL AS BIGINT), CAST(0 AS BIGINT) FROM top UNION ALL
 SELECT k.meter_id, k.b, k.a, CAST({place} AS BIGINT), CAST(coalesce(r.sec, k.a) AS BIGINT), CAST(CASE WHEN r.a IS NOT NULL THEN {after} WHEN k.b - k.a + 1 > {cfg.max_w2} THEN k.b + 1 WHEN k.b - k.a >= {length} THEN error('W2 is longer than the segments') ELSE k.a END AS BIGINT)
 FROM (SELECT walk.meter_id, walk.b + 1 AS b, walk.nxt AS a FROM walk JOIN top USING (meter_id) WHERE walk.b < top.n) k LEFT JOIN rep r ON r.meter_id = k.meter_id AND r.b = k.b AND r.a = k.a)
{tail}"""


OUTPUTS = """SELECT y.meter_id, y.w AS s, ev IS NOT NULL AS d, e.w AS event_s FROM walk JOIN pt y ON y.meter_id = walk.meter_id AND y.o = walk.b
 LEFT JOIN pt e ON e.meter_id = walk.meter_id AND e.o = walk.ev WHERE walk.b >= 0"""


def outputs(feature_sql: str, cfg: DetectorConfig, length: int = LENGTH) -> str:
    return detector(feature_sql, cfg, OUTPUTS, length)


def dbscan(points: str, dims: int, eps: float, min_pts: int, metric: str = "euclid") -> str:
    """(grp, ord, label) from ``points`` (grp, ord, x0, ...)."""
    diff = [f"(m.x{i} - n.x{i})" for i in range(dims)]
    near = " + ".join(f"abs{d}" for d in diff) + f" <= {eps}" if metric == "cityblock" else " + ".join(f"{d} * {d}" for d in diff) + f" <= {eps * eps}"
    return f"""WITH RECURSIVE pt AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY grp ORDER BY ord) - 1 AS o FROM ({points})),
nb AS MATERIALIZED (SELECT m.grp, m.o AS i, n.o AS j FROM pt m JOIN pt n ON m.grp = n.grp WHERE {near}),
core AS MATERIALIZED (SELECT grp, i FROM nb GROUP BY ALL HAVING count(*) >= {min_pts}),
grow(grp, k, i) AS (SELECT grp, i, i FROM core UNION SELECT g.grp, g.k, c.i FROM grow g JOIN nb ON nb.grp = g.grp AND nb.i = g.i AND nb.j > g.k JOIN core c ON c.grp = g.grp AND c.i = nb.j),
named AS MATERIALIZED (SELECT grp, i, min(k) AS k FROM grow GROUP BY ALL),
edge AS (SELECT nb.grp, nb.i, min(c.k) AS k FROM nb JOIN named c ON c.grp = nb.grp AND c.i = nb.j GROUP BY ALL)
SELECT pt.grp, pt.ord, CAST(coalesce(named.k, edge.k, -1) AS BIGINT) AS label FROM pt LEFT JOIN named ON named.grp = pt.grp AND named.i = pt.o LEFT JOIN edge ON edge.grp = pt.grp AND edge.i = pt.o"""
