"""DuckDB SQL with the closed-form answers on the fixtures; independent of the engine's own methods."""

from __future__ import annotations

# The street lattice: column places gx, row places gy, edges with block geometry.
LATTICE = """
g AS (SELECT 3 * CAST(floor((floor(sqrt(count(*))) - 1) / 3) AS BIGINT) + 1 AS s FROM part),
gx AS (SELECT c, CAST(coalesce(sum(h) OVER (ORDER BY c ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS x, h
  FROM (SELECT p_partkey AS c, 2 + p_size % 7 AS h FROM part, g WHERE p_partkey < s)),
gy AS (SELECT r, CAST(coalesce(sum(h) OVER (ORDER BY r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS y, h
  FROM (SELECT p_partkey - s AS r, 2 + p_size % 7 AS h FROM part, g WHERE p_partkey >= s AND p_partkey < 2 * s)),
nodes AS (SELECT r * s + c AS node_id, r, c, x, y FROM gx, gy, g WHERE {node}),
edges AS (SELECT row_number() OVER (ORDER BY u, v) - 1 AS edge_id, * FROM (
  SELECT r * s + c AS u, r * s + c + 1 AS v, gx.h AS w, r, c, true AS east FROM gx, gy, g WHERE c < s - 1 AND {east}
  UNION ALL SELECT r * s + c AS u, (r + 1) * s + c AS v, gy.h AS w, r, c, false AS east FROM gx, gy, g WHERE r < s - 1 AND {south})),
"""
STREETS = LATTICE.format(node="(r % 3 = 0 OR c % 3 = 0)", east="r % 3 = 0", south="c % 3 = 0")
FULL = LATTICE.format(node="true", east="true", south="true")

# A point with the two ends of its block: places and offsets.
_SPOT = """
{name} AS (
  SELECT id, {keep} e.edge_id, {off} AS off, e.w,
    CASE WHEN east THEN 'e' || e.r || '/' || (e.c // {m}) ELSE 's' || e.c || '/' || (e.r // {m}) END AS block,
    CASE WHEN east THEN px.x + {off} - x0.x ELSE py.y + {off} - y0.y END AS o1,
    CASE WHEN east THEN x1.x - px.x - {off} ELSE y1.y - py.y - {off} END AS o2,
    CASE WHEN east THEN x0.x ELSE px.x END AS x1, CASE WHEN east THEN py.y ELSE y0.y END AS y1,
    CASE WHEN east THEN x1.x ELSE px.x END AS x2, CASE WHEN east THEN py.y ELSE y1.y END AS y2
  FROM {source} JOIN edges e ON e.edge_id = ({place}) % (SELECT count(*) FROM edges)
  JOIN gx px ON px.c = e.c JOIN gy py ON py.r = e.r
  JOIN gx x0 ON x0.c = e.c // {m} * {m} JOIN gy y0 ON y0.r = e.r // {m} * {m}
  LEFT JOIN gx x1 ON x1.c = e.c // {m} * {m} + {m} LEFT JOIN gy y1 ON y1.r = e.r // {m} * {m} + {m}
),
"""
POIS = "(SELECT s_suppkey AS id, s_nationkey AS category FROM supplier)"
SPARSE = "(SELECT s_suppkey AS id, s_nationkey AS category FROM supplier WHERE s_nationkey = 0 OR (s_suppkey = 0 AND NOT EXISTS (SELECT 1 FROM supplier WHERE s_nationkey = 0)))"
CUSTOMERS = "(SELECT c_custkey AS id FROM customer)"


def spots(m: int = 3, pois: str = POIS, queries: str = CUSTOMERS) -> str:
    p = _SPOT.format(name="p", keep="category,", source=pois, place="id * 7919 + 13", off="((id * 31) % e.w)", m=m)
    return p + _SPOT.format(name="q", keep="", source=queries, place="id * 104729 + 7", off="((id * 17) % e.w)", m=m)


DISTANCE = """
d AS (
  SELECT q.id AS query_id, p.id AS poi_id, p.category, CAST(least(
    q.o1 + p.o1 + abs(q.x1 - p.x1) + abs(q.y1 - p.y1), q.o1 + p.o2 + abs(q.x1 - p.x2) + abs(q.y1 - p.y2),
    q.o2 + p.o1 + abs(q.x2 - p.x1) + abs(q.y2 - p.y1), q.o2 + p.o2 + abs(q.x2 - p.x2) + abs(q.y2 - p.y2),
    CASE WHEN q.block = p.block THEN abs(q.o1 - p.o1) ELSE 1000000000 END) AS BIGINT) AS dist
  FROM q, p
)
"""


def lattice_knn(k: int, *, full: bool = False, pois: str = POIS, extra: str = "") -> str:
    """The k nearest POIs of every customer by the lattice's closed-form distance."""
    m = 1 if full else 3
    return f"""
WITH {FULL if full else STREETS} {spots(m, pois)} {DISTANCE}
SELECT query_id, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM (
  SELECT query_id, poi_id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, poi_id) AS rank FROM d {extra}
) WHERE rank <= {k}"""

DEGREES = "deg AS (SELECT n.node_id, CAST(count(e.u) AS INTEGER) AS degree FROM nodes n LEFT JOIN (SELECT u FROM edges UNION ALL SELECT v FROM edges) e ON e.u = n.node_id GROUP BY n.node_id),"
# Segments of the street lattice: blocks, of which the two at each corner are one.
SEGMENTS = """
block AS (
  SELECT r * s + a.c AS n1, r * s + b.c AS n2, b.x - a.x AS len FROM gy, gx a JOIN gx b ON b.c = a.c + 3, g WHERE r % 3 = 0 AND a.c % 3 = 0
  UNION ALL SELECT a.r * s + c, b.r * s + c, b.y - a.y FROM gx, gy a JOIN gy b ON b.r = a.r + 3, g WHERE c % 3 = 0 AND a.r % 3 = 0
),
corner AS (SELECT unnest([0, s - 1, (s - 1) * s, s * s - 1]) AS k FROM g),
half AS (SELECT k, CASE WHEN n1 = k THEN n2 ELSE n1 END AS far, len FROM block JOIN corner ON n1 = k OR n2 = k),
seg AS (
  SELECT n1 AS lo, n2 AS hi, len FROM block WHERE n1 NOT IN (SELECT k FROM corner) AND n2 NOT IN (SELECT k FROM corner)
  UNION ALL SELECT min(far), max(far), CAST(sum(len) AS BIGINT) FROM half GROUP BY k
),
"""
# The line: positions of nodes along it, points by the placement rule.
LINE = """
n AS (SELECT s_suppkey AS u, 1 + s_nationkey % 5 AS w, sum(1 + s_nationkey % 5) OVER (ORDER BY s_suppkey) - (1 + s_nationkey % 5) AS loc FROM supplier),
len AS (SELECT CAST(sum(w) AS BIGINT) AS l, count(*) AS e FROM n),
"""
LINE_POIS = "p AS (SELECT s_suppkey AS poi_id, CAST(n.loc + (s_suppkey * 31) % n.w AS BIGINT) AS loc FROM supplier JOIN n ON n.u = (s_suppkey * 7919 + 13) % (SELECT e FROM len)),"
LINE_ANCHORS = "a AS (SELECT unnest(range(0, l, 12)) AS loc FROM len UNION ALL SELECT l FROM len),"
LINE_LABELS = """
lab AS (
  SELECT a.loc, poi_id, CAST(abs(a.loc - p.loc) AS BIGINT) AS dist, row_number() OVER (PARTITION BY poi_id, a.loc > p.loc ORDER BY abs(a.loc - p.loc)) AS j FROM a, p WHERE a.loc <> p.loc
  UNION ALL SELECT a.loc, poi_id, 0, 0 FROM a, p WHERE a.loc = p.loc
),
"""
HOMES = "homes(home, fx, fy, f) AS (VALUES (0, 0.25, 0.25, 0.03), (1, 0.75, 0.30, 0.05), (2, 0.30, 0.75, 0.04), (3, 0.80, 0.80, 0.08)),"
CHECKINS = HOMES + """
ext AS (SELECT (SELECT CAST(max(x) AS DOUBLE) FROM gx) AS ex, (SELECT CAST(max(y) AS DOUBLE) FROM gy) AS ey),
raw AS (
  SELECT event_id, ts, CASE WHEN user_id % 10 <= 3 THEN 0 WHEN user_id % 10 <= 6 THEN 1 WHEN user_id % 10 <= 8 THEN 2 ELSE 3 END AS home,
    sqrt(2 * value / 50) AS rr, 2 * pi() * (CAST(props ->> '$.k' AS DOUBLE) + 0.5) / 100 AS th FROM events
),
ck AS (
  SELECT event_id, ts, raw.home, CAST(fx AS DOUBLE) * ex + CAST(f AS DOUBLE) * ex * rr * cos(th) AS x, CAST(fy AS DOUBLE) * ey + CAST(f AS DOUBLE) * ex * rr * sin(th) AS y
  FROM raw JOIN homes ON homes.home = raw.home, ext
),
"""
# Fixed parameters of the mixture queries: the homes themselves with equal weights.
MIX = """
m AS (SELECT home AS i, 0.25 AS pi, CAST(fx AS DOUBLE) * ex AS mx, CAST(fy AS DOUBLE) * ey AS my, CAST(f AS DOUBLE) * ex AS s FROM homes, ext),
dens AS (SELECT event_id, i, x, y, m.s, pi, (x - mx) ** 2 + (y - my) ** 2 AS d2, exp(-((x - mx) ** 2 + (y - my) ** 2) / (2 * m.s ** 2)) / (2 * pi() * m.s ** 2) AS f FROM ck, m),
tot AS (SELECT event_id, sum(0.25 * f) AS t, ln(sum(0.25 * f)) AS ll FROM dens GROUP BY event_id),
"""
# Nodes of the street lattice as points between the ends of their block, and zones around the snapped homes.
ZONES = """
spot AS (
  SELECT n.node_id, n.x, n.y, CASE WHEN n.c % 3 = 0 AND n.r % 3 = 0 THEN NULL WHEN n.r % 3 = 0 THEN 'e' || n.r || '/' || (n.c // 3) ELSE 's' || n.c || '/' || (n.r // 3) END AS block,
    CASE WHEN n.r % 3 = 0 THEN x0.x ELSE n.x END AS x1, CASE WHEN n.r % 3 = 0 THEN n.y ELSE y0.y END AS y1,
    CASE WHEN n.r % 3 = 0 THEN coalesce(xe.x, x0.x) ELSE n.x END AS x2, CASE WHEN n.r % 3 = 0 THEN n.y ELSE coalesce(ye.y, y0.y) END AS y2
  FROM (SELECT *, CASE WHEN c % 3 = 0 THEN c ELSE c // 3 * 3 END AS c0, CASE WHEN c % 3 = 0 THEN c ELSE c // 3 * 3 + 3 END AS ce,
      CASE WHEN r % 3 = 0 THEN r ELSE r // 3 * 3 END AS r0, CASE WHEN r % 3 = 0 THEN r ELSE r // 3 * 3 + 3 END AS re FROM nodes) n
    JOIN gx x0 ON x0.c = n.c0 JOIN gx xe ON xe.c = n.ce JOIN gy y0 ON y0.r = n.r0 JOIN gy ye ON ye.r = n.re
),
centre AS (
  SELECT home, arg_min(node_id, (d, node_id)) AS node_id FROM (
    SELECT home, node_id, sqrt((x - CAST(fx AS DOUBLE) * ex) ** 2 + (y - CAST(fy AS DOUBLE) * ey) ** 2) AS d FROM homes, ext, nodes) GROUP BY home
),
rd AS (SELECT CAST(floor(0.12 * greatest(ex, ey)) AS BIGINT) AS r FROM ext),
zone AS (
  SELECT home AS cluster_id, b.node_id, CAST(least(
    abs(a.x - a.x1) + abs(a.y - a.y1) + abs(b.x - b.x1) + abs(b.y - b.y1) + abs(a.x1 - b.x1) + abs(a.y1 - b.y1),
    abs(a.x - a.x1) + abs(a.y - a.y1) + abs(b.x - b.x2) + abs(b.y - b.y2) + abs(a.x1 - b.x2) + abs(a.y1 - b.y2),
    abs(a.x - a.x2) + abs(a.y - a.y2) + abs(b.x - b.x1) + abs(b.y - b.y1) + abs(a.x2 - b.x1) + abs(a.y2 - b.y1),
    abs(a.x - a.x2) + abs(a.y - a.y2) + abs(b.x - b.x2) + abs(b.y - b.y2) + abs(a.x2 - b.x2) + abs(a.y2 - b.y2),
    CASE WHEN a.block = b.block THEN abs(a.x - b.x) + abs(a.y - b.y) ELSE 1000000000 END) AS BIGINT) AS dist
  FROM centre JOIN spot a ON a.node_id = centre.node_id, spot b
),
hot AS (SELECT * FROM zone, rd WHERE dist <= r),
hot_edge AS (SELECT * FROM edges WHERE u IN (SELECT node_id FROM hot) AND v IN (SELECT node_id FROM hot)),
"""
