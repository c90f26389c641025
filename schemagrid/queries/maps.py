"""Queries of networks, preparation and grids, each with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import extended, grids, ilp, networks, prep
from ..schema import NETS
from ..sources.tables import table
from . import sql
from .common import base

Q: dict = {}
O: dict = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


def text(c: str):
    return F.concat_ws(",", c).alias("lines")


RINGS = """
deg AS (SELECT net, node_id, count(*) AS k FROM (SELECT net, unnest([u, v]) AS node_id FROM edges) GROUP BY ALL),
cen AS (SELECT net, node_id FROM (SELECT *, row_number() OVER (PARTITION BY net ORDER BY k DESC, node_id) AS i FROM deg) WHERE i = 1),
orf AS (SELECT net, d, x AS cx, y AS cy, ceil(sqrt((greatest(x - x0, x0 + cols * d - x) ** 2 + greatest(y - y0, y0 + rows * d - y) ** 2)::DOUBLE) / d)::BIGINT AS rings FROM cen JOIN sp USING (net, node_id)),
ring AS (SELECT net, rings, r, {slots} AS n FROM (SELECT net, rings, unnest(range(1, rings + 1)) AS r FROM orf))"""

# --- networks -----------------------------------------------------------------------------------

for _net in NETS[1:]:
    query(f"net_nodes_{_net.removesuffix('_net')}", sql.base(f"SELECT net, node_id, x, y FROM nodes WHERE starts_with(net, '{_net}')", stations_only=True))(
        lambda s, d, n=_net: networks.normalised(networks.raw_stations(s, d, n)).select("net", "node_id", "x", "y")
    )
    query(f"net_edges_{_net.removesuffix('_net')}", sql.base(f"SELECT net, edge_id, u, v, array_to_string(lines, ',') AS lines FROM edges WHERE starts_with(net, '{_net}')"))(
        lambda s, d, n=_net: networks.network(s, d, n)[1].select("net", "edge_id", "u", "v", text("lines"))
    )

query("net_edges_rng", sql.base("""
SELECT p.net, p.node_id AS u, q.node_id AS v FROM nodes p JOIN nodes q ON p.net = q.net AND p.node_id < q.node_id
WHERE p.net != 'hub_net' AND NOT EXISTS (SELECT 1 FROM nodes w WHERE w.net = p.net AND w.node_id NOT IN (p.node_id, q.node_id)
  AND greatest((p.x - w.x) ** 2 + (p.y - w.y) ** 2, (q.x - w.x) ** 2 + (q.y - w.y) ** 2) < (p.x - q.x) ** 2 + (p.y - q.y) ** 2)""", stations_only=True))(
    lambda s, d: networks.gabriel(base(s, d).nodes.where("net != 'hub_net'"), "rng")
)

query("net_nodes_hub", sql.base("SELECT net, node_id, x, y FROM nodes WHERE net = 'hub_net'", stations_only=True))(lambda s, d: networks.hub_net(s, d)[0].select("net", "node_id", "x", "y"))
query("net_edges_hub", sql.base("SELECT net, edge_id, u, v, array_to_string(lines, ',') AS lines FROM edges WHERE net = 'hub_net'"))(lambda s, d: networks.hub_net(s, d)[1].select("net", "edge_id", "u", "v", text("lines")))
query("net_star", """SELECT 'star_net' AS net, node_id, x, y, 0::BIGINT AS deg FROM (SELECT 0 AS node_id, 0 AS x, 0 AS y) WHERE false UNION ALL
SELECT 'star_net', n_nationkey::BIGINT, (CASE WHEN a < 10000 THEN a WHEN a < 20000 THEN 10000 WHEN a < 30000 THEN 30000 - a ELSE 0 END)::BIGINT, (CASE WHEN a < 10000 THEN 0 WHEN a < 20000 THEN a - 10000 WHEN a < 30000 THEN 10000 ELSE 40000 - a END)::BIGINT, 1
FROM (SELECT n_nationkey, n_nationkey * 1600 AS a FROM nation) UNION ALL SELECT 'star_net', 100, 5000, 5000, (SELECT count(*) FROM nation)""")(
    lambda s, d: (lambda n, e: n.join(prep.degrees(e), ["net", "node_id"]).select("net", "node_id", "x", "y", "deg"))(*networks.star_net(s, d))
)
query("net_lines_nation", sql.base("SELECT line, count(*) AS n_edges FROM (SELECT unnest(lines) AS line FROM edges WHERE net = 'nation_net') GROUP BY line"))(
    lambda s, d: base(s, d).edges.where("net = 'nation_net'").select(F.explode("lines").alias("line")).groupBy("line").agg(F.count("*").alias("n_edges"))
)

# --- preparation --------------------------------------------------------------------------------

query("cell_size_all", sql.base("SELECT net, d FROM dd"))(lambda s, d: (lambda b: prep.cell_size(b.all_nodes, b.all_edges))(base(s, d)))
query("padded_bbox_all", sql.base("SELECT net, d, x0, y0, cols, rows FROM fr"))(lambda s, d: base(s, d).frames)
query("snap_all", sql.base("SELECT net, node_id, gx, gy FROM sp"))(lambda s, d: (lambda b: prep.snap(b.nodes, b.frames).select("net", "node_id", F.col("gx").cast("bigint"), F.col("gy").cast("bigint")))(base(s, d)))
HALVES = """
he AS (SELECT net, edge_id, unnest([u, v]) AS node_id, unnest([xv - xu, xu - xv]) AS dx, unnest([yv - yu, yu - yv]) AS dy FROM chain),
rot AS MATERIALIZED (SELECT net, node_id, edge_id, row_number() OVER (PARTITION BY net, node_id ORDER BY CASE WHEN dy > 0 OR dy = 0 AND dx > 0 THEN 0 ELSE 1 END, CASE WHEN dy = 0 AND dx < 0 THEN -4 ELSE round(atan2(dy, dx), 10) END, edge_id) AS pos, count(*) OVER (PARTITION BY net, node_id) AS deg FROM he)"""
query("rotation_all", sql.base("SELECT net, node_id, edge_id, pos, deg FROM rot", HALVES))(
    lambda s, d: (lambda b: prep.rotation(b.nodes, b.edges).select("net", "node_id", "edge_id", F.col("pos").cast("bigint"), F.col("deg").cast("bigint")))(base(s, d))
)
query("degree_hist", sql.base("SELECT net, deg, count(*) AS n FROM (SELECT net, node_id, count(*) AS deg FROM (SELECT net, unnest([u, v]) AS node_id FROM edges) GROUP BY ALL) GROUP BY net, deg"))(
    lambda s, d: prep.degrees(base(s, d).edges).groupBy("net", "deg").agg(F.count("*").alias("n"))
)


def split_counts(spark, sf_dir, limit):
    b = base(spark, sf_dir)
    _, edges, made = prep.split_nodes(b.nodes, b.edges, limit)
    worst = prep.degrees(edges).groupBy("net").agg(F.max("deg").alias("max_deg"))
    count = made.groupBy("net").agg(F.count("*").alias("n_new"))
    n = edges.groupBy("net").agg(F.count("*").alias("n_edges"))
    return n.join(worst, "net").join(count, "net", "left").select("net", F.coalesce("n_new", F.lit(0)).alias("n_new"), "n_edges", (F.col("max_deg") <= limit).alias("fits"))


for _d in (3, 4, 6):
    query(f"split_counts_d{_d}", sql.base(f"""
SELECT net, coalesce(sum(CASE WHEN deg > {_d} THEN (deg - {_d} + {_d} - 3) // ({_d} - 2) END), 0)::BIGINT AS n_new, any_value(m) + coalesce(sum(CASE WHEN deg > {_d} THEN (deg - {_d} + {_d} - 3) // ({_d} - 2) END), 0)::BIGINT AS n_edges, true AS fits
FROM (SELECT net, node_id, count(*) AS deg FROM (SELECT net, unnest([u, v]) AS node_id FROM edges) GROUP BY ALL) JOIN (SELECT net, count(*) AS m FROM edges GROUP BY net) USING (net) GROUP BY net"""))(
        lambda s, d, k=_d: split_counts(s, d, k)
    )
query("split_edges_d4", sql.base("""
SELECT net, edge_id, (count(*) FILTER (deg > 4 AND pos > 3))::BIGINT AS moved FROM rot GROUP BY net, edge_id""", HALVES))(
    lambda s, d: (lambda b: prep.split_nodes(b.nodes, b.edges, 4)[1].where("edge_id > 0").select("net", "edge_id", F.expr("cast(if(u < 0, 1, 0) + if(v < 0, 1, 0) AS bigint)").alias("moved")))(base(s, d))
)


def big_hubs(spark, arms: int = 200):
    """Two hubs of ``arms`` edges each, joined by one: (nodes, edges), literal rows; hub 1's arms are 10..., hub 2's 20010... ."""
    at = spark.range(arms).select(F.col("id").alias("i"), F.inline(F.array(*[F.struct(F.lit(h).alias("hub"), F.lit(b).alias("first"), F.lit(x).alias("cx")) for h, b, x in ((1, 10, 0), (2, 20010, 100000))])))
    one = F.lit("hubs").alias("net")
    place = [F.expr("cx + cast(round(10000 * cos(2 * pi() * i / 200 + 0.01)) AS bigint)").alias("x"), F.expr("cast(round(10000 * sin(2 * pi() * i / 200 + 0.01)) AS bigint)").alias("y")]
    nodes = at.select(one, (F.col("first") + F.col("i")).alias("node_id"), *place)
    nodes = nodes.unionByName(spark.createDataFrame([("hubs", 1, 0, 0), ("hubs", 2, 100000, 0)], "net string, node_id bigint, x bigint, y bigint")).withColumn("is_station", F.lit(True))
    edges = at.select(one, F.col("hub").cast("bigint").alias("u"), (F.col("first") + F.col("i")).cast("bigint").alias("v"), F.array(F.concat(F.lit("L"), F.col("i") % 7)).alias("lines"))
    between = spark.createDataFrame([("hubs", 1, 2, ["L"])], "net string, u bigint, v bigint, lines array<string>")
    return nodes, networks.numbered(edges.unionByName(between))


def split_hubs(spark, limit: int):
    """Nodes, different node ids, edges, different edge ids and the greatest degree after splitting; all ids must differ."""
    nodes, edges, made = prep.split_nodes(*big_hubs(spark), limit)
    n = nodes.agg(F.count("*").alias("n_nodes"), F.count_distinct("node_id").alias("node_ids"))
    m = edges.agg(F.count("*").alias("n_edges"), F.count_distinct("edge_id").alias("edge_ids"))
    deg = prep.degrees(edges).agg(F.max("deg").alias("max_deg"))
    rot = prep.split_rotation(*big_hubs(spark), limit).agg(F.count("*").alias("ends"), F.max("deg").cast("bigint").alias("rot_deg"))
    return n.crossJoin(m).crossJoin(deg).crossJoin(rot).withColumn("layout_degree", F.lit(limit))


# 201 edges at each hub: ceil((201 - D) / (D - 2)) new nodes each; two ends of each edge
query("split_big_hubs", " UNION ALL ".join(f"SELECT 402 + 2 * c AS n_nodes, 402 + 2 * c AS node_ids, 401 + 2 * c AS n_edges, 401 + 2 * c AS edge_ids, {d} AS max_deg, 802 + 4 * c AS ends, {d} AS rot_deg, {d} AS layout_degree FROM (SELECT ((201 - {d} + {d} - 3) // ({d} - 2))::BIGINT AS c)" for d in (4, 6, 8)))(
    lambda s, d: networks.union([split_hubs(s, k) for k in (4, 6, 8)])
)


def far_chains(spark, sf_dir):
    """Chains between nodes of large ids, one for each customer: (1, 20000), (2, 40000) and so on, 50 in a net, must become edges of different ids."""
    of = table(spark, sf_dir, "customer").select(networks.district("chains", "c_custkey", 50).alias("net"), (F.col("c_custkey") + 1).alias("u"))
    ends = of.select("net", "u", (F.lit(20000) * F.col("u")).alias("v"), (F.lit(-1) * F.col("u")).alias("m"))
    nodes = ends.select("net", F.explode(F.array("u", "m", "v")).alias("node_id")).select("net", "node_id", F.col("node_id").alias("x"), F.lit(0).cast("bigint").alias("y"), F.lit(True).alias("is_station"))
    edges = ends.select("net", F.explode(F.array(F.struct(F.col("m").alias("u"), F.col("u").alias("v")), F.struct(F.col("m").alias("u"), "v"))).alias("e")).select("net", "e.u", "e.v", F.array(F.lit("L")).alias("lines"))
    nodes, edges, gone = prep.contract_degree2(nodes, networks.numbered(edges))
    made = edges.groupBy("net").agg(F.count("*").alias("n"), F.count_distinct("edge_id").alias("ids"), F.sum(F.col("v") - F.col("u")).alias("s"))
    return made.join(gone.groupBy("net").agg(F.count("*").alias("gone"), F.count_distinct("edge_id").alias("chains")), "net", "left")


query("contract_far_chains", "SELECT 'chains_' || (c_custkey // 50) AS net, count(*) AS n, count(*) AS ids, sum(19999 * (c_custkey + 1))::BIGINT AS s, count(*) AS gone, count(*) AS chains FROM customer GROUP BY 1")(far_chains)


def contract_counts(spark, sf_dir):
    b = base(spark, sf_dir)
    nodes, edges, gone = prep.contract_degree2(b.all_nodes, b.all_edges)
    count = lambda df, c: df.groupBy("net").agg(F.count("*").alias(c))
    return count(nodes, "n_nodes").join(count(edges, "n_edges"), "net").join(count(gone, "n_gone"), "net", "left").na.fill(0)


# a chain is followed from its ends by recursion; stations of degree 2 with equal lines belong to chains too
query("contract_counts", sql.base("""
SELECT net, n_nodes, n_gone, m + n_less AS n_edges FROM (SELECT net, count(*) FILTER (NOT gone) AS n_nodes, count(*) FILTER (gone) AS n_gone FROM flags GROUP BY net)
JOIN (SELECT net, count(*) AS m FROM all_e GROUP BY net) USING (net)
JOIN (SELECT net, coalesce(sum(1 - n), 0)::BIGINT AS n_less FROM (SELECT DISTINCT net FROM all_e) LEFT JOIN good USING (net) GROUP BY net) USING (net)""", """
all_e AS (SELECT a.net, a.edge_id * 10 + a.i AS sid, a.node_id AS p, b.node_id AS q, e.lines FROM mid a JOIN mid b ON a.net = b.net AND a.edge_id = b.edge_id AND b.i = a.i + 1 JOIN edges e ON e.net = a.net AND e.edge_id = a.edge_id),
both_e AS (SELECT net, sid, p AS a, q AS b, lines FROM all_e UNION ALL SELECT net, sid, q, p, lines FROM all_e),
inner_n AS (SELECT net, a AS node_id FROM both_e GROUP BY net, a HAVING count(*) = 2 AND count(DISTINCT lines) = 1),
walk AS (
  WITH RECURSIVE w AS (
    SELECT b.net, b.a AS head, b.a AS prev, b.b AS cur, b.sid, [b.b] AS path FROM both_e b WHERE NOT EXISTS (SELECT 1 FROM inner_n i WHERE i.net = b.net AND i.node_id = b.a)
    UNION ALL
    SELECT w.net, w.head, w.cur, b.b, b.sid, list_append(w.path, b.b) FROM w JOIN inner_n i ON i.net = w.net AND i.node_id = w.cur JOIN both_e b ON b.net = w.net AND b.a = w.cur AND b.sid != w.sid)
  SELECT net, head, cur AS tail, path FROM w WHERE NOT EXISTS (SELECT 1 FROM inner_n i WHERE i.net = w.net AND i.node_id = w.cur)),
chains AS (SELECT net, head, tail, path, len(path) AS n FROM walk WHERE head < tail),
good AS (SELECT net, head, tail, any_value(path) AS path, any_value(n) AS n FROM chains c GROUP BY net, head, tail HAVING count(*) = 1 AND any_value(n) > 1),
inside AS (SELECT DISTINCT net, unnest(path[1:-2]) AS node_id, true AS gone FROM good),
flags AS (SELECT net, node_id, coalesce(gone, false) AS gone FROM (SELECT DISTINCT net, node_id FROM mid) LEFT JOIN inside USING (net, node_id))"""))(contract_counts)  # fmt: skip

# --- grids --------------------------------------------------------------------------------------

big = lambda *cs: [F.col(c).cast("bigint") for c in cs]
EDGE_COLS = ("ax", "ay", "bx", "by", "dir", "span")
for _g in grids.GRIDS:
    query(f"grid_{_g}_nodes", sql.grid(_g, "SELECT net, gx::BIGINT AS gx, gy::BIGINT AS gy FROM gp"))(lambda s, d, g=_g: base(s, d).grid(g)[0].select("net", *big("gx", "gy")))
    query(f"grid_{_g}_edges", sql.grid(_g, 'SELECT net, ax::BIGINT AS ax, ay::BIGINT AS ay, bx::BIGINT AS bx, by_::BIGINT AS "by", dir::BIGINT AS dir, span::BIGINT AS span FROM ge'))(
        lambda s, d, g=_g: base(s, d).grid(g)[1].select("net", *big(*EDGE_COLS))
    )
    query(f"ext_size_{_g}", sql.grid(_g, """SELECT net, n, m, n + 2 * m AS xn, 3 * m + bends AS xm FROM (SELECT net, count(*) AS n FROM gp GROUP BY net) JOIN (SELECT net, count(*) AS m FROM ge GROUP BY net) USING (net)
JOIN (SELECT net, sum(k * (k - 1) // 2)::BIGINT AS bends FROM (SELECT net, x, y, count(*) AS k FROM (SELECT net, ax AS x, ay AS y FROM ge UNION ALL SELECT net, bx, by_ FROM ge) GROUP BY ALL) GROUP BY net) USING (net)"""))(
        lambda s, d, g=_g: extended.grid_size(*base(s, d).grid(g))
    )

frame_of = lambda s, cols, rows: s.range(1).select(F.lit("test").alias("net"), F.lit(1000).cast("bigint").alias("d"), F.lit(0).cast("bigint").alias("x0"), F.lit(0).cast("bigint").alias("y0"), F.lit(cols).cast("bigint").alias("cols"), F.lit(rows).cast("bigint").alias("rows"))
query("grid_worked_7x7", "SELECT 'test' AS net, 49::BIGINT AS n, 156::BIGINT AS m, 361::BIGINT AS xn, 1380::BIGINT AS xm")(lambda s, d: extended.grid_size(grids.full_nodes(f := frame_of(s, 6, 6)), grids.full_edges(f)))
query("grid_worked_21x21", "SELECT 'test' AS net, 441::BIGINT AS n, 1640::BIGINT AS m, 3721::BIGINT AS xn, 15800::BIGINT AS xm")(lambda s, d: extended.grid_size(grids.full_nodes(f := frame_of(s, 20, 20)), grids.full_edges(f)))
query("hull_vertices", sql.base("SELECT net, x, y FROM (SELECT DISTINCT s.net, s.x1 AS x, s.y1 AS y FROM side s WHERE NOT EXISTS (SELECT 1 FROM pad p JOIN pad q ON q.net = p.net WHERE p.net = s.net AND (p.x - s.x1) * (q.y - s.y1) = (p.y - s.y1) * (q.x - s.x1) AND (p.x - s.x1) * (q.x - s.x1) + (p.y - s.y1) * (q.y - s.y1) < 0))", sql.HULL_POINTS))(
    lambda s, d: (lambda b: grids.convex_hull(grids.padded_points(b.nodes, b.frames)).select("net", "x", "y"))(base(s, d))
)
query("quadtree_cells", sql.grid("quadtree", "SELECT net, side, cx, cy, n, leaf FROM cells"))(lambda s, d: (lambda b: grids.quadtree_cells(b.nodes, b.frames))(base(s, d)))
query("quadtree_cropped_size", sql.grid("quadtree", "SELECT net, (SELECT count(*) FROM gp WHERE gp.net = fr.net AND gx <= cols AND gy <= rows) AS n, (SELECT count(*) FROM ge WHERE ge.net = fr.net AND greatest(ax, bx) <= cols AND greatest(ay, by_) <= rows) AS m FROM fr"))(
    lambda s, d: (lambda b, c: c[0].groupBy("net").agg(F.count("*").alias("n")).join(c[1].groupBy("net").agg(F.count("*").alias("m")), "net"))(b := base(s, d), grids.cropped(*b.grid("quadtree"), b.frames))
)
query("hanan_rect_nodes", sql.base("SELECT a.net, a.gx::BIGINT AS gx, b.gy::BIGINT AS gy FROM (SELECT DISTINCT net, gx FROM sp) a JOIN (SELECT DISTINCT net, gy FROM sp) b USING (net)"))(
    lambda s, d: (lambda b: grids.rectilinear_hanan(prep.snap(b.nodes, b.frames))[0].select("net", *big("gx", "gy")))(base(s, d))
)


def saturation(spark, sf_dir):
    """Points of the Hanan grid of three points on an 8 x 8 lattice after 1 to 4 iterations."""
    f, p, out = frame_of(spark, 7, 7), spark.createDataFrame([("test", 1, 1), ("test", 2, 5), ("test", 6, 3)], "net string, gx int, gy int"), None
    for k in range(1, 5):
        n = grids.hanan_grid(p, f, k)[0].agg(F.lit(k).alias("k"), F.count("*").alias("n"))
        out = n if out is None else out.unionByName(n)
    return out


def saturation_sql() -> str:
    ctes, seeds = ["s0 AS (SELECT * FROM (VALUES (1, 1), (2, 5), (6, 3)) t(x, y))", "lat AS (SELECT x, y FROM (SELECT unnest(range(0, 8)) AS x), (SELECT unnest(range(0, 8)) AS y))"], "s0"
    for k in range(1, 5):
        hits = " + ".join(f"EXISTS (SELECT 1 FROM {seeds} s WHERE {c})::INT" for c in ("s.y = lat.y", "s.x = lat.x", "s.x - s.y = lat.x - lat.y", "s.x + s.y = lat.x + lat.y"))
        ctes.append(f"s{k} AS MATERIALIZED (SELECT x, y FROM lat WHERE {hits} >= 2)")
        seeds = f"s{k}"
    return "WITH " + ",\n".join(ctes) + " " + " UNION ALL ".join(f"SELECT {k} AS k, count(*) AS n FROM s{k}" for k in range(1, 5))


query("ohg_saturation_3pt", saturation_sql())(saturation)


def net_saturation(spark, sf_dir):
    """Points of each net's Hanan grid after 1 to 3 iterations, and of the full lattice."""
    b = base(spark, sf_dir)
    snapped = prep.snap(b.nodes, b.frames)
    parts = [(b.grid(f"ohg{k}")[0] if k < 3 else grids.hanan_grid(snapped, b.frames, 3)[0]).groupBy("net").agg(F.lit(k).alias("k"), F.count("*").alias("n")) for k in (1, 2, 3)]
    return networks.union([*parts, b.frames.select("net", F.lit(0).alias("k"), F.expr("(cols + 1) * (rows + 1)").alias("n"))])


query("ohg_saturation_nets", sql.base("SELECT net, 1 AS k, count(*) AS n FROM gp1 GROUP BY net UNION ALL SELECT net, 2, count(*) FROM gp2 GROUP BY net UNION ALL SELECT net, 3, count(*) FROM gp GROUP BY net UNION ALL SELECT net, 0, (cols + 1) * (rows + 1) FROM fr", "\n" + sql.hanan_ctes(3)))(net_saturation)
query("in_hull_all", sql.base("SELECT net, node_id FROM nodes"))(
    lambda s, d: (lambda b: grids.in_hull(b.nodes, grids.convex_hull(grids.padded_points(b.nodes, b.frames))).select("net", "node_id"))(base(s, d))
)
query("ortho_frame_wide", sql.base("SELECT net, ceil(d * 4 / pi())::BIGINT AS d, cx, cy, ceil(sqrt((greatest(cx - x0, x0 + cols * fr.d - cx) ** 2 + greatest(cy - y0, y0 + rows * fr.d - cy) ** 2)::DOUBLE) / ceil(fr.d * 4 / pi()))::BIGINT AS rings FROM orf JOIN fr USING (net, d)", RINGS.format(slots="8")))(
    lambda s, d: (lambda b: grids.orthoradial_frame(b.nodes, b.edges, b.frames, "4d/pi").select("net", "d", "cx", "cy", F.col("rings").cast("bigint")))(base(s, d))
)
query("grid_subset_check", sql.base("SELECT net, g.grid, 0::BIGINT AS n_outside FROM fr, (VALUES ('hull'), ('ohg1'), ('ohg2')) g(grid)"))(
    lambda s, d: (lambda b: networks.union([b.frames.select("net").join(b.grid(g)[0].exceptAll(b.grid("full")[0]).groupBy("net").agg(F.count("*").alias("k")), "net", "left").select("net", F.lit(g).alias("grid"), F.coalesce("k", F.lit(0)).alias("n_outside")) for g in ("hull", "ohg1", "ohg2")]))(base(s, d))
)

TRI = """
tp AS (SELECT net, r, q FROM (SELECT net, cols, unnest(range(0, ceil(sqrt(4.0::DOUBLE * rows * rows / 3))::BIGINT + 1)) AS r FROM fr), LATERAL (SELECT unnest(range(-cols - 2 - r, 2 * cols + 2)) AS q) WHERE 2 * q + r BETWEEN 0 AND 2 * cols)"""
query("tri_nodes", sql.base("SELECT net, q::BIGINT AS gx, r::BIGINT AS gy FROM tp", TRI))(lambda s, d: grids.triangular_nodes(base(s, d).frames).select("net", *big("gx", "gy")))
query("tri_edges", sql.base('SELECT a.net, a.q::BIGINT AS ax, a.r::BIGINT AS ay, b.q::BIGINT AS bx, b.r::BIGINT AS "by", s.dir::BIGINT AS dir, 1::BIGINT AS span FROM tp a, (VALUES (0, 1, 0), (1, 0, 1), (2, -1, 1)) s(dir, dx, dy) JOIN tp b ON b.net = a.net AND b.q = a.q + dx AND b.r = a.r + dy', TRI))(
    lambda s, d: grids.triangular_edges(grids.triangular_nodes(base(s, d).frames)).select("net", *big(*EDGE_COLS))
)
FIXED, DOUBLED = RINGS.format(slots="8"), RINGS.format(slots="8 * (1 << (length(bin(r)) - 1))")
ortho_frame = lambda s, d: (lambda b: grids.orthoradial_frame(b.nodes, b.edges, b.frames))(base(s, d))
query("ortho_frame", sql.base("SELECT net, d, cx, cy, rings FROM orf", FIXED))(lambda s, d: ortho_frame(s, d).select("net", "d", "cx", "cy", F.col("rings").cast("bigint")))
for _name, _cte, _dbl in (("ortho", FIXED, False), ("pseudo_ortho", DOUBLED, True)):
    query(f"{_name}_nodes", sql.base("SELECT net, r::BIGINT AS gx, j::BIGINT AS gy FROM (SELECT net, r, unnest(range(0, n)) AS j FROM ring) UNION ALL SELECT net, 0, 0 FROM orf", _cte))(
        lambda s, d, x=_dbl: grids.orthoradial_nodes(ortho_frame(s, d), 8, x).select("net", *big("gx", "gy"))
    )
    query(f"{_name}_edges", sql.base("""
SELECT net, r::BIGINT AS ax, j::BIGINT AS ay, r::BIGINT AS bx, ((j + 1) % n)::BIGINT AS "by", 1::BIGINT AS dir, 1::BIGINT AS span, round(r * 8.0 / n, 6)::DOUBLE AS w FROM (SELECT net, r, n, unnest(range(0, n)) AS j FROM ring)
UNION ALL SELECT a.net, a.r, a.j, a.r + 1, a.j * b.n // a.n, 0, 1, 1.0 FROM (SELECT net, r, n, unnest(range(0, n)) AS j FROM ring) a JOIN ring b ON b.net = a.net AND b.r = a.r + 1
UNION ALL SELECT net, 0, 0, 1, unnest([0, 2, 4, 6]), 0, 1, 1.0 FROM orf""", _cte))(lambda s, d, x=_dbl: grids.orthoradial_edges(ortho_frame(s, d), 8, x).select("net", *big(*EDGE_COLS), "w"))  # fmt: skip
query("pseudo_ortho_max_degree", sql.base("SELECT net, 4::BIGINT AS max_deg FROM orf", DOUBLED))(
    lambda s, d: grids.orthoradial_edges(ortho_frame(s, d)).select("net", F.explode(F.array(extended.key("ax", "ay"), extended.key("bx", "by"))).alias("g")).groupBy("net", "g").agg(F.count("*").alias("k")).groupBy("net").agg(F.max("k").alias("max_deg"))
)

# --- extended grid, weights, model --------------------------------------------------------------

CROSS = """
half AS MATERIALIZED (SELECT net, ax, ay, bx, by_, dir, 2 * ax + k * sign(bx - ax) AS hx, 2 * ay + k * sign(by_ - ay) AS hy FROM ge, LATERAL (SELECT unnest(range(1, 2 * span)) AS k)),
cr AS MATERIALIZED (SELECT a.net, a.ax AS ax1, a.ay AS ay1, a.bx AS bx1, a.by_ AS by1, b.ax AS ax2, b.ay AS ay2, b.bx AS bx2, b.by_ AS by2 FROM half a JOIN half b ON a.net = b.net AND a.hx = b.hx AND a.hy = b.hy AND a.dir < b.dir)"""
for _g in ("full", "quadtree", "ohg1"):
    query(f"crossings_{_g}", sql.grid(_g, "SELECT net, count(*) AS n FROM cr GROUP BY net", CROSS))(lambda s, d, g=_g: grids.crossing_pairs(base(s, d).grid(g)[1]).groupBy("net").agg(F.count("*").alias("n")))
    query(f"preserved_weights_{_g}", sql.grid(_g, "SELECT net, span::BIGINT AS span, count(*) AS n, round(any_value(span * 1.0 + (span - 1) * 0.25), 6)::DOUBLE AS w FROM ge GROUP BY net, span"))(
        lambda s, d, g=_g: extended.preserve_cost(base(s, d).grid(g)[1], c180=0.25).groupBy("net", F.col("span").cast("bigint").alias("span")).agg(F.count("*").alias("n"), F.first("w").alias("w"))
    )


def preserved_by_units(spark, sf_dir):
    """Sparse edges against the sum of the weights of the full edges that they stand for."""
    b = base(spark, sf_dir)
    unit = extended.edge_weights(b.grid("full")[1], dir_offset={1: 0.5, 3: 0.25})
    return extended.preserve_cost(b.grid("ohg1")[1], unit.select("net", "ax", "ay", "dir", "w"), c180=0.125).select("net", *big(*EDGE_COLS), "w")


query("preserved_weights_by_units", sql.grid("ohg1", 'SELECT net, ax::BIGINT AS ax, ay::BIGINT AS ay, bx::BIGINT AS bx, by_::BIGINT AS "by", dir::BIGINT AS dir, span::BIGINT AS span, round(span * (1 + CASE dir WHEN 1 THEN 0.5 WHEN 3 THEN 0.25 ELSE 0 END) + (span - 1) * 0.125, 6)::DOUBLE AS w FROM ge'))(preserved_by_units)
for _lay, _n, _costs in (("octi", 8, (0.0, 1.0, 1.5, 2.0)), ("ortho", 4, (0.0, 1.0))):
    _shift = extended.bend_shift(_costs, _n)
    _case = " ".join(f"WHEN {k} THEN {c + _shift}" for k, c in enumerate(_costs))
    query(f"bend_edges_{_lay}", f"SELECT p::INT AS p, q::INT AS q, ({_n // 2} - least(q - p, {_n} - (q - p)))::INT AS steps, (CASE {_n // 2} - least(q - p, {_n} - (q - p)) {_case} END)::DOUBLE AS w FROM (SELECT unnest(range(0, {_n})) AS p), (SELECT unnest(range(0, {_n})) AS q) WHERE p < q")(
        lambda s, d, lay=_lay, n=_n: extended.bend_edges(s.range(n).select(F.lit("t").alias("net"), F.lit(1).alias("gid"), F.col("id").cast("int").alias("port")), lay).select("p", "q", "steps", "w")
    )


def user_bends(spark, sf_dir):
    """Bends between the six ports of a user's point; a port is open if the user has an event in its four hours."""
    port = table(spark, sf_dir, "events").select(F.lit("t").alias("net"), F.col("user_id").alias("gid"), F.expr("cast(hour(ts) div 4 AS int)").alias("port")).distinct()
    return extended.bend_edges(port, "hexa").select("gid", "p", "q", "steps", "w")


query("bend_edges_hexa", """WITH po AS (SELECT DISTINCT user_id AS gid, (hour(ts) // 4)::INT AS port FROM events),
be AS (SELECT a.gid, a.port AS p, b.port AS q, (3 - least(b.port - a.port, 6 - (b.port - a.port)))::INT AS steps FROM po a JOIN po b ON a.gid = b.gid AND a.port < b.port)
SELECT gid, p, q, steps, (CASE steps WHEN 0 THEN 1 WHEN 1 THEN 2 ELSE 3 END)::DOUBLE AS w FROM be""")(user_bends)


def bend_shifts(spark, sf_dir):
    """The shift of each supplier's own table of bend costs in each layout: the mean price of its lines, by quantity modulo 4, is the cost of 0 to 3 steps."""
    line = table(spark, sf_dir, "lineitem").select("l_suppkey", (F.col("l_quantity").cast("bigint") % 4).alias("k"), F.round(F.col("l_extendedprice") * 100).cast("bigint").alias("c"))
    cost = [F.coalesce(F.expr(f"sum(c) FILTER (WHERE k = {k}) div count(c) FILTER (WHERE k = {k})"), F.lit(0)).cast("double") for k in range(4)]
    at = line.groupBy("l_suppkey").agg(F.array(*cost).alias("costs"))
    return networks.union([at.select("l_suppkey", F.lit(k).alias("layout"), extended.bend_shift_of("costs", n).alias("shift")) for k, n in extended.LAYOUT_DEGREE.items() if k in ("octi", "hexa", "ortho")])


query("bend_shift_triangle", """WITH c AS (SELECT l_suppkey, l_quantity::BIGINT % 4 AS k, (sum(round(l_extendedprice * 100)::BIGINT) // count(*))::DOUBLE AS c FROM lineitem GROUP BY ALL),
t AS (SELECT l_suppkey, list_value(coalesce(max(c) FILTER (k = 0), 0), coalesce(max(c) FILTER (k = 1), 0), coalesce(max(c) FILTER (k = 2), 0), coalesce(max(c) FILTER (k = 3), 0)) AS cs FROM c GROUP BY l_suppkey),
tri AS (SELECT layout, n // 2 - least(abs(p - r), n - abs(p - r)) + 1 AS pr, n // 2 - least(abs(p - q), n - abs(p - q)) + 1 AS pq, n // 2 - least(abs(q - r), n - abs(q - r)) + 1 AS qr
  FROM (VALUES ('octi', 8), ('hexa', 6), ('ortho', 4)) l(layout, n), (SELECT unnest(range(8)) AS p), (SELECT unnest(range(8)) AS q), (SELECT unnest(range(8)) AS r) WHERE p < n AND q < n AND r < n AND p != q AND q != r AND p != r)
SELECT l_suppkey, layout, greatest(max(cs[pr] - cs[pq] - cs[qr]), 0)::DOUBLE AS shift FROM t, tri GROUP BY l_suppkey, layout""")(bend_shifts)
query("extended_rows_ohg1", sql.grid("ohg1", """SELECT net, kind, count(*) AS n, round(sum(w), 4)::DOUBLE AS w FROM (
  SELECT net, 'grid' AS kind, span - 1.0 AS w FROM ge UNION ALL SELECT net, 'sink', 0.0 FROM (SELECT net FROM ge UNION ALL SELECT net FROM ge)
  UNION ALL SELECT a.net, 'bend', CASE 4 - least(abs(a.p - b.p), 8 - abs(a.p - b.p)) WHEN 0 THEN 1.0 WHEN 1 THEN 2.0 WHEN 2 THEN 2.5 ELSE 3.0 END FROM po a JOIN po b ON a.net = b.net AND a.x = b.x AND a.y = b.y AND a.p < b.p) GROUP BY net, kind""", """
po AS (SELECT net, ax AS x, ay AS y, dir AS p FROM ge UNION ALL SELECT net, bx, by_, dir + 4 FROM ge)"""))(
    lambda s, d: extended.extended(*base(s, d).grid("ohg1"))[1].groupBy("net", "kind").agg(F.count("*").alias("n"), F.round(F.sum("w"), 4).alias("w"))
)
CAND = """
ca AS MATERIALIZED (SELECT sp.net, node_id, gp.gx, gp.gy, (gp.gx * d - (x - x0)) * (gp.gx * d - (x - x0)) + (gp.gy * d - (y - y0)) * (gp.gy * d - (y - y0)) AS far FROM sp JOIN gp ON gp.net = sp.net
  WHERE 4 * far <= 25 * d * d)"""


def candidates_radius(spark, sf_dir):
    """Candidates of each node, the sum of their squared distances in units of the nodes' positions, and how many displacements are wrong."""
    b = base(spark, sf_dir)
    at = extended.candidates(b.nodes, b.grid("ohg1")[0], b.frames).join(b.nodes, ["net", "node_id"]).join(b.frames, "net")
    far = F.expr("(gx * d - (x - x0)) * (gx * d - (x - x0)) + (gy * d - (y - y0)) * (gy * d - (y - y0))")
    wrong = F.abs(F.col("disp") - F.sqrt(F.col("far").cast("double")) / F.col("d")) > 1e-6
    return at.withColumn("far", far).groupBy("net", "node_id").agg(F.count("*").alias("n"), F.sum("far").alias("far"), F.count_if(wrong).alias("n_wrong"))


query("candidates_radius", sql.grid("ohg1", "SELECT net, node_id, count(*) AS n, sum(far)::BIGINT AS far, 0::BIGINT AS n_wrong FROM ca GROUP BY net, node_id", CAND))(candidates_radius)


def ilp_params(b, kind):
    points, edges = b.grid(kind)
    return ilp.parameters(b.nodes, b.edges, points, edges, grids.crossing_pairs(edges), extended.candidates(b.nodes, points, b.frames))


ILP = CROSS + "," + CAND + """,
sz AS (SELECT net, n, m, n + 2 * m AS xn, 3 * m + bends AS xm FROM (SELECT net, count(*) AS n FROM gp GROUP BY net) JOIN (SELECT net, count(*) AS m FROM ge GROUP BY net) USING (net)
  JOIN (SELECT net, sum(k * (k - 1) // 2)::BIGINT AS bends FROM (SELECT net, x, y, count(*) AS k FROM (SELECT net, ax AS x, ay AS y FROM ge UNION ALL SELECT net, bx, by_ FROM ge) GROUP BY ALL) GROUP BY net) USING (net)),
d3 AS (SELECT net, coalesce(sum(k) FILTER (k >= 3), 0)::BIGINT AS d3, count(*) FILTER (k >= 3) AS n3 FROM (SELECT net, node_id, count(*) AS k FROM (SELECT net, unnest([u, v]) AS node_id FROM edges) GROUP BY ALL) GROUP BY net),
il AS (SELECT sz.net, nn + n + me * (xn - n) + me * n + me * n + n + m + coalesce(kk, 0) + 2 * d3 + n3 AS n_rows, 2 * me * xm + cc + 2 * d3 AS n_cols
  FROM sz JOIN d3 USING (net) JOIN (SELECT net, count(*) AS nn FROM nodes GROUP BY net) USING (net) JOIN (SELECT net, count(*) AS me FROM edges GROUP BY net) USING (net)
  JOIN (SELECT net, count(*) AS cc FROM ca GROUP BY net) USING (net) LEFT JOIN (SELECT net, count(*) AS kk FROM cr GROUP BY net) USING (net))"""
for _g in grids.GRIDS:
    query(f"ilp_sizes_{_g}", sql.grid(_g, "SELECT net, n_rows, n_cols FROM il", ILP))(lambda s, d, g=_g: ilp.ilp_sizes(ilp_params(base(s, d), g)))
