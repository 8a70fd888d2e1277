"""SQL twins of the registered queries, built from the definitions rather than from the methods."""

from __future__ import annotations

U = "CAST(5000 AS DOUBLE)"


def axis(key: str, k: int) -> str:
    shift, prime = ((271828, 999983), (314159, 999959))[k]
    u = f"(({key} + {shift}) % {prime})"
    return f"((({u} * {u}) % {prime}) * {u} % {prime}) * {U} / {prime}"


def located(key: str) -> str:
    return f"{axis(key, 0)} AS x, {axis(key, 1)} AS y"


PART = f"SELECT p_partkey AS oid, {located('p_partkey')}, p_size / CAST(50 AS DOUBLE) AS a1, (p_retailprice - 900) / CAST(100 AS DOUBLE) AS a2, p_type AS category FROM part"
LINE_OID = "(((l_orderkey * 8 + l_linenumber) * 20011 + l_partkey) * 1009 + l_suppkey)"
LINE = f"SELECT {LINE_OID} AS oid, {located(LINE_OID)}, l_extendedprice / CAST(105000 AS DOUBLE) AS a1, l_quantity / CAST(50 AS DOUBLE) AS a2, l_returnflag AS category FROM lineitem"


def account(table: str) -> str:
    p, key = table[0], "s_suppkey" if table == "supplier" else "c_custkey"
    return f"SELECT {key} AS oid, {located(key)}, ({p}_acctbal + 1000) / CAST(11000 AS DOUBLE) AS a1, CAST(0 AS DOUBLE) AS a2, r_name AS category FROM {table} JOIN nation ON {p}_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


QUERIES = f"SELECT i AS qid, list_value({U} / 4, {U} / 2, {U} * 0.75)[CAST(i // 3 AS INT) + 1] AS x, list_value({U} / 4, {U} / 2, {U} * 0.75)[CAST(i % 3 AS INT) + 1] AS y FROM range(9) t(i)"
PROBES = "SELECT qid, j AS probe, x + (j // 5) * CAST(10 AS DOUBLE) - CAST(20 AS DOUBLE) AS x, y + (j % 5) * CAST(10 AS DOUBLE) - CAST(20 AS DOUBLE) AS y FROM q, range(25) t(j)"
#: Waypoints of each user in time order and the positions of a drive along them.
TRACE = f"SELECT user_id AS qid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS tick, ts, {located('event_id')} FROM events"


def drive(ticks: int, kmh: float = 80.0) -> str:
    step = f"(CAST({kmh} AS DOUBLE) / CAST(3600 AS DOUBLE))"
    return f"""
      SELECT qid, CAST(t AS BIGINT) AS tick, x + ((t * {step} - since) / leg) * (x2 - x) AS x, y + ((t * {step} - since) / leg) * (y2 - y) AS y
      FROM (SELECT *, until - leg AS since FROM (SELECT *, sum(leg) OVER (PARTITION BY qid ORDER BY tick) AS until FROM (
        SELECT *, sqrt((x2 - x) ** 2 + (y2 - y) ** 2) AS leg FROM (
          SELECT qid, tick, x, y, lead(x) OVER w AS x2, lead(y) OVER w AS y2 FROM ({TRACE}) WINDOW w AS (PARTITION BY qid ORDER BY tick)) WHERE x2 IS NOT NULL))),
        LATERAL (SELECT unnest(range(CAST(ceil(since / {step}) AS BIGINT), CAST(least(ceil(until / {step}) - 1, {ticks - 1}) AS BIGINT) + 1)) AS t)"""


def d2(a: str, b: str) -> str:
    return f"(({a}.x - {b}.x) * ({a}.x - {b}.x) + ({a}.y - {b}.y) * ({a}.y - {b}.y))"


def distance(a: str, b: str) -> str:
    return f"sqrt{d2(a, b)}"


BETTER = "r.a1 <= o.a1 AND r.a2 <= o.a2 AND r.d <= o.d AND (r.a1 < o.a1 OR r.a2 < o.a2 OR r.d < o.d)"


def skyline(objs: str = PART, metric: str | None = None, queries: str = QUERIES, key: str = "qid") -> str:
    d = metric or d2("o", "q")
    return f"""
WITH obj AS ({objs}), q AS ({queries}),
near AS (SELECT {", ".join("q." + k for k in key.split(", "))}, o.oid, o.a1, o.a2, {d} AS d FROM obj o, q)
SELECT {key}, oid FROM near o WHERE NOT EXISTS (SELECT 1 FROM near r WHERE {" AND ".join(f"r.{k} = o.{k}" for k in key.split(", "))} AND {BETTER})"""


THIRD = "(CAST(1 AS DOUBLE) / 3)"
SUM = f"({THIRD} * o.a1 + {THIRD} * o.a2 + {THIRD} * (dist / {U}))"
S = "CAST(0.01 AS DOUBLE)"
PRODUCT = f"(pow(o.a1 + {S}, {THIRD}) * pow(o.a2 + {S}, {THIRD}) * pow(dist / {U}, {THIRD}))"
STATIC_D = f"(pow(greatest(1 - o.a1, 0) + {S}, {THIRD}) * pow(greatest(1 - o.a2, 0) + {S}, {THIRD}))"
SCORES = {
    "sum": SUM,
    "product": PRODUCT,
    "distance": f"((dist / {U}) / {STATIC_D})",
    "blend": f"(0.5 * {SUM} + 0.5 * {PRODUCT})",
    "knn": f"(dist / {U})",
}
STATICS = {"sum": f"({THIRD} * o.a1 + {THIRD} * o.a2)", "product": f"(pow(o.a1 + {S}, {THIRD}) * pow(o.a2 + {S}, {THIRD}))", "distance": STATIC_D, "knn": "CAST(0 AS DOUBLE)"}


def topk(name: str, k: int, objs: str = PART, dist: str | None = None, columns: str = "qid, rank, oid, round(score, 6) AS score") -> str:
    return f"""
WITH obj AS ({objs}), q AS ({QUERIES}),
s AS (SELECT qid, oid, {SCORES[name]} AS score FROM (SELECT q.qid, o.*, {dist or distance("o", "q")} AS dist FROM obj o, q) o),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score, oid) AS rank FROM s)
SELECT {columns} FROM r WHERE rank <= {k}"""


#: Radius inside which object t stays preferred to p, in scaled units.
GAP = {
    "sum": f"greatest(((p.s + {THIRD} * p.d) - (t.s + {THIRD} * t.d)) / (2 * {THIRD}), (p.s - t.s) / {THIRD} - t.d)",
    "product": f"(pow(p.s / t.s, 1 / {THIRD}) * p.d - t.d) / (1 + pow(p.s / t.s, 1 / {THIRD}))",
    "distance": "(t.s * p.d - p.s * t.d) / (t.s + p.s)",
    "knn": "(p.d - t.d) / 2",
}
FLAT = "CASE WHEN gap = 0 THEN CAST('inf' AS DOUBLE) ELSE (pd * pd - td * td) / (2 * gap) END"


def zone(name: str, k: int, m: int, how: str = "gap") -> str:
    if how == "gap":
        pairs = f"SELECT p.qid, p.oid, min(greatest({GAP[name]}, 0)) AS r FROM p JOIN t USING (qid) GROUP BY p.qid, p.oid"
    else:
        mu = {"product": f"pow(t.s / p.s, 1 / {THIRD})", "distance": "p.s / t.s", "knn": "CAST(1 AS DOUBLE)"}[name]
        pairs = f"""
  SELECT qid, oid, min(greatest(CASE WHEN abs(mu - 1) < 1e-12 THEN {FLAT}
    WHEN gap = 0 THEN CASE WHEN mu < 1 THEN CAST('inf' AS DOUBLE) ELSE 0 END
    WHEN mu < 1 THEN sqrt((qx - cx) * (qx - cx) + (qy - cy) * (qy - cy)) - mu * gap / abs(1 - mu * mu)
    ELSE mu * gap / abs(1 - mu * mu) - sqrt((qx - cx) * (qx - cx) + (qy - cy) * (qy - cy)) END, 0)) AS r
  FROM (SELECT *, CASE WHEN abs(mu - 1) < 1e-12 THEN 0 ELSE (px - mu * mu * tx) / (1 - mu * mu) END AS cx, CASE WHEN abs(mu - 1) < 1e-12 THEN 0 ELSE (py - mu * mu * ty) / (1 - mu * mu) END AS cy
    FROM (SELECT p.qid, p.oid, p.x AS px, p.y AS py, p.d AS pd, t.x AS tx, t.y AS ty, t.d AS td, p.qx, p.qy, {mu} AS mu, sqrt((p.x - t.x) * (p.x - t.x) + (p.y - t.y) * (p.y - t.y)) AS gap FROM p JOIN t USING (qid)))
  GROUP BY qid, oid"""
    return f"""
WITH obj AS ({PART}), q AS ({QUERIES}),
s AS (SELECT qid, oid, x / {U} AS x, y / {U} AS y, qx, qy, dist / {U} AS d, {STATICS[name]} AS s, {SCORES[name]} AS score
  FROM (SELECT q.qid, q.x / {U} AS qx, q.y / {U} AS qy, o.*, {distance("o", "q")} AS dist FROM obj o, q) o),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score, oid) AS rank FROM s),
t AS (SELECT * FROM r WHERE rank <= {k}), p AS (SELECT * FROM r WHERE rank > {k}),
c AS ({pairs}),
n AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY r, oid) AS n FROM c)
SELECT qid, round(max(r) FILTER (n = {m}) * {U}, 6) AS radius,
  list_aggregate(list_sort((SELECT list(oid) FROM t WHERE t.qid = n.qid) || coalesce(list(oid) FILTER (n < {m}), [])), 'string_agg', ',') AS carry
FROM n WHERE n <= {m} GROUP BY qid"""


def skyline_circle(m: int, objs: str = PART) -> str:
    return f"""
WITH obj AS ({objs}), q AS ({QUERIES}),
near AS (SELECT q.qid, q.x AS qx, q.y AS qy, o.*, {d2("o", "q")} AS d FROM obj o, q),
t AS (SELECT * FROM near o WHERE NOT EXISTS (SELECT 1 FROM near r WHERE r.qid = o.qid AND {BETTER})),
c AS (SELECT p.qid, p.oid, max(CASE WHEN p.x = t.x AND p.y = t.y THEN CASE WHEN t.a1 <> p.a1 OR t.a2 <> p.a2 THEN CAST('inf' AS DOUBLE) ELSE 0 END
    ELSE (p.d - t.d) / (2 * sqrt((t.x - p.x) * (t.x - p.x) + (t.y - p.y) * (t.y - p.y))) END) AS r
  FROM near p JOIN t ON t.qid = p.qid AND t.a1 <= p.a1 AND t.a2 <= p.a2 WHERE NOT EXISTS (SELECT 1 FROM t u WHERE u.qid = p.qid AND u.oid = p.oid) GROUP BY p.qid, p.oid),
n AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY r, oid) AS n FROM c)
SELECT qid, round(max(r) FILTER (n = {m}), 6) AS radius,
  list_aggregate(list_sort((SELECT list(oid) FROM t WHERE t.qid = n.qid) || coalesce(list(oid) FILTER (n < {m}), [])), 'string_agg', ',') AS carry
FROM n WHERE n <= {m} GROUP BY qid"""


def membership(objs: str) -> str:
    """A position is in the zone if the skyline there is that of the query."""
    return f"""
WITH obj AS ({objs}), q AS ({QUERIES}), pr AS ({PROBES}),
w AS (SELECT o.oid, o.x, o.y, r.x AS rx, r.y AS ry, (o.a1 <> r.a1 OR o.a2 <> r.a2) AS strict FROM obj o JOIN obj r ON r.a1 <= o.a1 AND r.a2 <= o.a2 AND r.oid <> o.oid),
plc AS (SELECT qid, CAST(-1 AS BIGINT) AS probe, x, y FROM q UNION ALL SELECT qid, probe, x, y FROM pr),
gone AS (SELECT DISTINCT plc.qid, plc.probe, w.oid FROM plc JOIN w ON ((w.rx - plc.x) * (w.rx - plc.x) + (w.ry - plc.y) * (w.ry - plc.y)) < ((w.x - plc.x) * (w.x - plc.x) + (w.y - plc.y) * (w.y - plc.y))
  OR (w.strict AND ((w.rx - plc.x) * (w.rx - plc.x) + (w.ry - plc.y) * (w.ry - plc.y)) = ((w.x - plc.x) * (w.x - plc.x) + (w.y - plc.y) * (w.y - plc.y)))),
sets AS (SELECT qid, probe, count(*) AS n, sum(hash(oid) % 1000000007) AS h FROM gone GROUP BY qid, probe)
SELECT a.qid, a.probe, a.n = b.n AND a.h = b.h AS inside FROM sets a JOIN sets b ON a.qid = b.qid AND b.probe = -1 WHERE a.probe >= 0"""


MEMBERSHIP = membership(PART)


def ticks_topk(name: str, k: int, ticks: int) -> str:
    return f"""
WITH obj AS ({PART}), tr AS ({drive(ticks)}),
s AS (SELECT qid, tick, oid, {SCORES[name]} AS score FROM (SELECT q.qid, q.tick, o.*, {distance("o", "q")} AS dist FROM obj o, tr q) o),
best AS (SELECT qid, tick, arg_min(oid, score, {k}) AS ids FROM s GROUP BY qid, tick)"""


def ticks_skyline(ticks: int) -> str:
    return f"""
WITH obj AS ({account("supplier")}), tr AS ({drive(ticks)}),
near AS (SELECT q.qid, q.tick, o.oid, o.a1, o.a2, {d2("o", "q")} AS d FROM obj o, tr q),
sky AS (SELECT qid, tick, oid FROM near o WHERE NOT EXISTS (SELECT 1 FROM near r WHERE r.qid = o.qid AND r.tick = o.tick AND {BETTER})),
best AS (SELECT qid, tick, list_sort(list(oid)) AS ids FROM sky GROUP BY qid, tick)"""


CHANGED = "lag(ids) OVER (PARTITION BY qid ORDER BY tick)"


#: Positions just within the rim of a zone's circle and half way to it, of rows (qid, radius) named z.
_RIM = ((1.0, 0.0), (0.6, 0.8), (0.8, 0.6), (0.0, 1.0), (-0.6, 0.8), (-0.8, 0.6), (-1.0, 0.0), (-0.6, -0.8), (-0.8, -0.6), (0.0, -1.0), (0.6, -0.8), (0.8, -0.6))


def rim(zones: str) -> str:
    ways = ", ".join(f"({i}, CAST({s * dx!r} AS DOUBLE), CAST({s * dy!r} AS DOUBLE))" for i, (s, dx, dy) in enumerate((s, dx, dy) for s in (0.999, 0.5) for dx, dy in _RIM))
    return f"""SELECT * FROM (SELECT z.qid, CAST(w.i AS BIGINT) AS probe, q.x + z.radius * w.dx AS x, q.y + z.radius * w.dy AS y FROM ({zones}) z JOIN ({QUERIES}) q USING (qid), (VALUES {ways}) w(i, dx, dy) WHERE z.radius < CAST('inf' AS DOUBLE))
  WHERE x BETWEEN 0 AND 5000 AND y BETWEEN 0 AND 5000"""


def network_distances(side: int, rounds: int) -> str:
    """Least distances from the three sources, by so many rounds of relaxing all edges (CTEs d0 to d<rounds>)."""
    steps = [f"""v AS (SELECT i AS src, i // {side} AS r, i % {side} AS c FROM range({side * side}) t(i)),
e AS (SELECT a.src, b.src AS dst, 1 + ((a.src * 31 + b.src * 31) % 101) / CAST(101 AS DOUBLE) AS length FROM v a JOIN v b ON abs(a.r - b.r) + abs(a.c - b.c) = 1),
d0 AS MATERIALIZED (SELECT CAST(i AS BIGINT) AS qid, CAST(i * 61 AS BIGINT) AS vertex, CAST(0 AS DOUBLE) AS dist FROM range(3) t(i))"""]
    steps += [f"d{n} AS MATERIALIZED (SELECT qid, vertex, min(dist) AS dist FROM (SELECT * FROM d{n - 1} UNION ALL SELECT qid, CAST(dst AS BIGINT), dist + length FROM d{n - 1} JOIN e ON src = vertex) GROUP BY qid, vertex)" for n in range(1, rounds + 1)]
    return "WITH " + ",\n".join(steps)
