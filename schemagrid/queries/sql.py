"""DuckDB SQL of the derived networks, frames and grids, written apart from the engine."""

from __future__ import annotations

import re

HUB_POINTS = "(VALUES (0, 5000, 9500), (1, 9300, 6400), (2, 7650, 1350), (3, 2350, 1350), (4, 700, 6400)) h(r, x, y)"
NATION_OFFSETS = "(VALUES (0, 600, 300), (1, 0, 650), (2, -600, 300), (3, -400, -550), (4, 400, -550)) o(k, x, y)"

STATIONS = """
raw AS (
  SELECT 'nation_net' AS net, c.k AS node_id, c.rx, s.ry FROM
    (SELECT c_nationkey::BIGINT AS k, (sum(round(c_acctbal * 100)::BIGINT) // count(*))::BIGINT AS rx FROM customer GROUP BY 1) c
    JOIN (SELECT s_nationkey::BIGINT AS k, (sum(round(s_acctbal * 100)::BIGINT) // count(*))::BIGINT AS ry FROM supplier GROUP BY 1) s USING (k)
  UNION ALL
  SELECT 'supplier_net_' || (s_suppkey // {supplier}), s_suppkey, round(s_acctbal * 100)::BIGINT, ry FROM supplier
    JOIN (SELECT l_suppkey, (sum(round(l_extendedprice * 100)::BIGINT) // count(*))::BIGINT AS ry FROM lineitem GROUP BY 1) l ON l_suppkey = s_suppkey
  UNION ALL
  SELECT 'user_net_' || (user_id // {user}), user_id, (sum(round(value * 100)::BIGINT) // count(*))::BIGINT, (sum(hour(ts) * 60 + minute(ts)) // count(*))::BIGINT FROM events GROUP BY user_id
  UNION ALL
  SELECT 'vector_net_' || (vec_id // {vector}), vec_id, round(embedding[1]::DOUBLE * 1000000)::BIGINT, round(embedding[2]::DOUBLE * 1000000)::BIGINT FROM embeddings),
ext AS (SELECT net, min(rx) AS ax, max(rx) AS bx, min(ry) AS ay, max(ry) AS by_ FROM raw GROUP BY net),
nodes AS MATERIALIZED (
  SELECT net, min(node_id) AS node_id, x, y FROM (
    SELECT net, node_id, (rx - ax) * 10000 // greatest(bx - ax, 1) AS x, (ry - ay) * 10000 // greatest(by_ - ay, 1) AS y FROM raw JOIN ext USING (net))
  GROUP BY net, x, y
  UNION ALL SELECT 'hub_net', 100 + r, x, y FROM """ + HUB_POINTS + """
  UNION ALL SELECT 'hub_net', n_nationkey, h.x + o.x, h.y + o.y FROM nation JOIN """ + HUB_POINTS + """ ON r = n_regionkey JOIN """ + NATION_OFFSETS + """ ON k = n_nationkey // 5)"""

LINES = """
gab AS MATERIALIZED (
  SELECT p.net, regexp_extract(p.net, '^[a-z]+_net') AS family, p.node_id AS u, q.node_id AS v FROM nodes p JOIN nodes q ON p.net = q.net AND p.node_id < q.node_id
  WHERE p.net != 'hub_net' AND NOT EXISTS (SELECT 1 FROM nodes w WHERE w.net = p.net AND w.node_id NOT IN (p.node_id, q.node_id)
    AND (p.x - w.x) * (q.x - w.x) + (p.y - w.y) * (q.y - w.y) <= 0)),
trade AS (
  SELECT least(c_nationkey, s_nationkey) AS a, greatest(c_nationkey, s_nationkey) AS b, c_mktsegment AS seg, sum(l_quantity)::BIGINT AS qty
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2, 3),
seg AS (SELECT a, b, list_sort(list(seg)) AS lines FROM (SELECT *, row_number() OVER (PARTITION BY a, b ORDER BY qty DESC, seg) AS k FROM trade) WHERE k <= 2 GROUP BY a, b),
who AS (
  SELECT 'supplier_net' AS family, s_suppkey AS i, r_name AS line FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  UNION ALL SELECT 'user_net', user_id, event_type FROM (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY count(*) DESC, event_type) AS k FROM events GROUP BY 1, 2) WHERE k = 1
  UNION ALL SELECT 'vector_net', vec_id, label::VARCHAR FROM embeddings),
spoke AS (
  SELECT n_nationkey::BIGINT AS u, 100 + n_regionkey::BIGINT AS v, [r_name] AS lines FROM nation JOIN region ON n_regionkey = r_regionkey
  UNION ALL SELECT least(a.r_regionkey, b.r_regionkey)::BIGINT + 100, greatest(a.r_regionkey, b.r_regionkey)::BIGINT + 100, [least(a.r_name, b.r_name), greatest(a.r_name, b.r_name)] FROM region a JOIN region b ON b.r_regionkey = (a.r_regionkey + 1) % 5),
edges AS MATERIALIZED (
  SELECT net, row_number() OVER (PARTITION BY net ORDER BY u, v) AS edge_id, u, v, lines FROM (
    SELECT net, u, v, coalesce(lines, ['LOCAL']) AS lines FROM gab LEFT JOIN seg ON a = u AND b = v WHERE net = 'nation_net'
    UNION ALL SELECT g.net, g.u, g.v, list_sort(list_distinct([p.line, q.line])) FROM gab g JOIN who p ON p.family = g.family AND p.i = g.u JOIN who q ON q.family = g.family AND q.i = g.v
    UNION ALL SELECT 'hub_net', u, v, lines FROM spoke))"""

STOPS = """
chain AS (
  SELECT e.*, CASE net WHEN 'hub_net' THEN 0 ELSE 2 + (u + v) % 3 END AS k, p.x AS xu, p.y AS yu, q.x AS xv, q.y AS yv FROM edges e
  JOIN nodes p USING (net) JOIN nodes q USING (net) WHERE p.node_id = u AND q.node_id = v),
mid AS (
  SELECT net, edge_id, i, k, CASE WHEN i = 0 THEN u WHEN i = k + 1 THEN v ELSE -(10 * edge_id + i) END AS node_id,
    (xu * (k + 1 - i) + xv * i) // (k + 1) AS x, (yu * (k + 1 - i) + yv * i) // (k + 1) AS y
  FROM (SELECT *, unnest(range(0, k + 2)) AS i FROM chain)),
seglen AS (
  SELECT a.net, floor(sqrt(((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))::DOUBLE))::BIGINT AS len
  FROM mid a JOIN mid b ON a.net = b.net AND a.edge_id = b.edge_id AND b.i = a.i + 1),
dd AS (SELECT net, greatest(sum(len) // count(*), 1)::BIGINT AS d FROM seglen GROUP BY net),
fr AS MATERIALIZED (
  SELECT net, d, min(x) - d AS x0, min(y) - d AS y0, (max(x) - min(x) + 3 * d - 1) // d AS cols, (max(y) - min(y) + 3 * d - 1) // d AS rows
  FROM nodes JOIN dd USING (net) GROUP BY net, d),
sp AS (SELECT net, node_id, x, y, (2 * (x - x0) + d) // (2 * d) AS gx, (2 * (y - y0) + d) // (2 * d) AS gy, cols, rows, d, x0, y0 FROM nodes JOIN fr USING (net))"""

#: (grid points, grid edges) of each kind as CTEs gp(net, gx, gy) and ge(net, ax, ay, bx, by, dir, span).
FULL_POINTS = "gp AS (SELECT net, gx, gy FROM (SELECT *, unnest(range(0, cols + 1)) AS gx FROM fr), LATERAL (SELECT unnest(range(0, rows + 1)) AS gy))"
UNIT_EDGES = """
ge AS (SELECT p.net, p.gx AS ax, p.gy AS ay, q.gx AS bx, q.gy AS by_, s.dir, 1 AS span FROM gp p, (VALUES (0, 1, 0), (1, 1, 1), (2, 0, 1), (3, -1, 1)) s(dir, dx, dy)
  JOIN gp q ON q.net = p.net AND q.gx = p.gx + s.dx AND q.gy = p.gy + s.dy)"""

HULL_POINTS = """
pad AS (SELECT DISTINCT net, x + a * d AS x, y + b * d AS y FROM sp, (VALUES (1, 0), (-1, 0), (0, 1), (0, -1)) s(a, b)),
side AS (SELECT p.net, p.x AS x1, p.y AS y1, q.x AS x2, q.y AS y2 FROM pad p JOIN pad q ON p.net = q.net AND (p.x != q.x OR p.y != q.y)
  WHERE NOT EXISTS (SELECT 1 FROM pad r WHERE r.net = p.net AND (q.x - p.x) * (r.y - p.y) - (q.y - p.y) * (r.x - p.x) < 0)),
lat AS (SELECT net, gx, gy, x0 + gx * d AS px, y0 + gy * d AS py FROM (SELECT *, unnest(range(0, cols + 1)) AS gx FROM fr), LATERAL (SELECT unnest(range(0, rows + 1)) AS gy)),
gp AS (SELECT net, gx, gy FROM lat WHERE NOT EXISTS (SELECT 1 FROM side s WHERE s.net = lat.net AND (x2 - x1) * (py - y1) - (y2 - y1) * (px - x1) < 0))"""

QUADTREE = """
top AS (SELECT net, min(e) AS top FROM fr, (SELECT unnest(range(0, 12)) AS e) WHERE (1 << e) >= greatest(cols, rows) GROUP BY net),
lev AS (SELECT sp.net, (1 << l)::BIGINT AS side, (x - x0) // (d * (1 << l)) AS cx, (y - y0) // (d * (1 << l)) AS cy, count(*) AS n
  FROM sp JOIN top USING (net), LATERAL (SELECT unnest(range(0, top + 1)) AS l) GROUP BY ALL),
cut AS (SELECT * FROM lev WHERE n > 1 AND side >= 2),
cell AS (
  SELECT net, (1 << top)::BIGINT AS side, 0::BIGINT AS cx, 0::BIGINT AS cy FROM top
  UNION ALL SELECT net, side // 2, 2 * cx + a, 2 * cy + b FROM cut, (VALUES (0, 0), (0, 1), (1, 0), (1, 1)) s(a, b)),
cells AS (SELECT cell.*, coalesce(n, 0) AS n, NOT EXISTS (SELECT 1 FROM cut WHERE cut.net = cell.net AND cut.side = cell.side AND cut.cx = cell.cx AND cut.cy = cell.cy) AS leaf FROM cell LEFT JOIN lev USING (net, side, cx, cy)),
leaf AS (SELECT net, side AS s, cx * side AS x, cy * side AS y FROM cells WHERE leaf),
gp AS (SELECT DISTINCT net, x + a * s AS gx, y + b * s AS gy FROM leaf, (VALUES (0, 0), (0, 1), (1, 0), (1, 1)) q(a, b)),
sides AS (
  SELECT DISTINCT net, 0 AS dir, y + k * s AS c, x AS lo, x + s AS hi FROM leaf, (VALUES (0), (1)) q(k)
  UNION ALL SELECT DISTINCT net, 2, x + k * s, y, y + s FROM leaf, (VALUES (0), (1)) q(k)),
nxt AS (
  SELECT net, 0 AS dir, gy AS c, gx AS a, lead(gx) OVER (PARTITION BY net, gy ORDER BY gx) AS b FROM gp
  UNION ALL SELECT net, 2, gx, gy, lead(gy) OVER (PARTITION BY net, gx ORDER BY gy) FROM gp),
ge AS (
  SELECT net, CASE dir WHEN 0 THEN a ELSE c END AS ax, CASE dir WHEN 0 THEN c ELSE a END AS ay, CASE dir WHEN 0 THEN b ELSE c END AS bx, CASE dir WHEN 0 THEN c ELSE b END AS by_, dir, b - a AS span
  FROM nxt WHERE b IS NOT NULL AND EXISTS (SELECT 1 FROM sides s WHERE s.net = nxt.net AND s.dir = nxt.dir AND s.c = nxt.c AND s.lo <= nxt.a AND s.hi >= nxt.b)
  UNION ALL SELECT net, x, y, x + s, y + s, 1, s FROM leaf UNION ALL SELECT net, x + s, y, x, y + s, 3, s FROM leaf)"""


def hanan_ctes(iterations: int) -> str:
    parts, seeds = [], "sp"
    for k in range(1, iterations + 1):
        out = "gp" if k == iterations else f"gp{k}"
        lat = f"lat{k} AS (SELECT net, gx, gy FROM (SELECT net, cols, rows, unnest(range(0, cols + 1)) AS gx FROM fr), LATERAL (SELECT unnest(range(0, rows + 1)) AS gy))"
        lines = f"ln{k} AS (SELECT DISTINCT net, f.dir, CASE f.dir WHEN 0 THEN gy WHEN 1 THEN gx - gy WHEN 2 THEN gx ELSE gx + gy END AS c FROM {seeds}, (VALUES (0), (1), (2), (3)) f(dir))"
        on = f"on{k} AS (SELECT lat{k}.net, gx, gy, l.dir, l.c FROM lat{k} JOIN ln{k} l ON l.net = lat{k}.net AND l.c = CASE l.dir WHEN 0 THEN gy WHEN 1 THEN gx - gy WHEN 2 THEN gx ELSE gx + gy END)"
        parts += [lat, lines, on, f"{out} AS (SELECT net, gx, gy FROM on{k} GROUP BY ALL HAVING count(*) >= 2)"]
        seeds = out
    k = iterations
    parts.append(f"""
pt AS (SELECT o.net, o.gx, o.gy, o.dir, o.c, CASE o.dir WHEN 2 THEN o.gy ELSE o.gx END AS pos FROM on{k} o JOIN gp USING (net, gx, gy)),
nx AS (SELECT *, lead(gx) OVER w AS hx, lead(gy) OVER w AS hy, lead(pos) OVER w AS t FROM pt WINDOW w AS (PARTITION BY net, dir, c ORDER BY pos)),
ge AS (SELECT net, CASE dir WHEN 3 THEN hx ELSE gx END AS ax, CASE dir WHEN 3 THEN hy ELSE gy END AS ay, CASE dir WHEN 3 THEN gx ELSE hx END AS bx, CASE dir WHEN 3 THEN gy ELSE hy END AS by_, dir, t - pos AS span FROM nx WHERE t IS NOT NULL)""")
    return ",\n".join(parts)


GRID_CTES = {"full": FULL_POINTS + "," + UNIT_EDGES, "hull": HULL_POINTS + "," + UNIT_EDGES, "quadtree": QUADTREE, "ohg1": hanan_ctes(1), "ohg2": hanan_ctes(2)}
DISTRICTS = {"small": {"supplier": 40, "user": 50, "vector": 60}, "large": {"supplier": 100, "user": 150, "vector": 200}}


def base(select: str, *ctes: str, stations_only: bool = False, cap: str = "small") -> str:
    """A query over all networks: their stations, edges, stops and frames, further CTEs, and the select."""
    parts = [STATIONS.format(**DISTRICTS[cap])] + ([] if stations_only else [LINES, STOPS]) + list(ctes)
    return "WITH " + ",".join(parts) + "\n" + select


def grid(kind: str, select: str, *more: str) -> str:
    return base(select, "\n" + re.sub(r"\b(gp|ge|lat\d*|on\d|ln\d|cells|sides|leaf) AS \(", r"\1 AS MATERIALIZED (", GRID_CTES[kind]), *more)
