"""Relational operators, functions, sources and streams around the maps."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import scalar
from ..functions import table as table_functions
from ..operators import extended, grids, ilp, networks, prep
from ..plans.cut import cut
from ..sources import lattice
from ..sources.tables import table
from ..streaming import events as streams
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


# --- joins and sets -----------------------------------------------------------------------------

query("op_semi_nations_with_supplier", "SELECT n_nationkey, n_name FROM nation WHERE EXISTS (SELECT 1 FROM supplier WHERE s_nationkey = n_nationkey)")(
    lambda s, d: table(s, d, "nation").join(table(s, d, "supplier"), F.expr("n_nationkey = s_nationkey"), "left_semi").select("n_nationkey", "n_name")
)
query("op_anti_parts_unsold", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")(
    lambda s, d: table(s, d, "part").join(table(s, d, "lineitem").where("l_quantity > 45").select("l_partkey"), F.expr("p_partkey = l_partkey"), "left_anti").select("p_partkey")
)
query("op_outer_nation_suppliers", "SELECT n_name, count(s_suppkey) AS n FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_name")(
    lambda s, d: table(s, d, "nation").join(table(s, d, "supplier").select("s_suppkey", "s_nationkey"), F.expr("n_nationkey = s_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("n"))
)


def asof(spark, sf_dir):
    """The last earlier purchase of the same user at each click, by one window over both kinds."""
    e = table(spark, sf_dir, "events").where("event_type IN ('click', 'purchase')").select("user_id", "ts", "event_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_purchase", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'click'").select("user_id", "event_id", F.coalesce("last_purchase", F.lit(-1)).alias("last_purchase"))


query("op_asof_events", "SELECT c.user_id, c.event_id, coalesce((SELECT arg_max(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.user_id = c.user_id AND p.event_type = 'purchase' AND (p.ts, p.event_id) < (c.ts, c.event_id)), -1) AS last_purchase FROM events c WHERE c.event_type = 'click'")(asof)


def interval_leaf(spark, sf_dir):
    """The quadtree leaf of each station: an interval join made an equi-join on the leaf's side and cell."""
    b = base(spark, sf_dir)
    leaf = grids.quadtree_cells(b.nodes, b.frames).where("leaf").select("net", "side", "cx", "cy")
    sides = leaf.select("net", "side").distinct()
    at = b.nodes.join(b.frames, "net").join(sides, "net").select("net", "node_id", "side", F.expr("(x - x0) div (d * side)").alias("cx"), F.expr("(y - y0) div (d * side)").alias("cy"))
    return at.join(leaf, ["net", "side", "cx", "cy"]).select("net", "node_id", "side")


query("op_interval_leaf", sql.grid("quadtree", "SELECT sp.net, node_id, s AS side FROM sp JOIN leaf ON leaf.net = sp.net AND (sp.x - x0) >= leaf.x * d AND (sp.x - x0) < (leaf.x + s) * d AND (sp.y - y0) >= leaf.y * d AND (sp.y - y0) < (leaf.y + s) * d"))(interval_leaf)
TRADE_SQL = "trade AS (SELECT least(c_nationkey, s_nationkey) AS a, greatest(c_nationkey, s_nationkey) AS b, c_mktsegment AS segment, sum(l_quantity)::BIGINT AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2, 3)"
for _kind in ("rollup", "cube"):
    query(f"op_{_kind}_trade", f"WITH {TRADE_SQL} SELECT coalesce(a, -1) AS a, coalesce(segment, 'all') AS segment, sum(qty)::BIGINT AS qty, count(*) AS n FROM trade GROUP BY {_kind.upper()} (a, segment)")(
        lambda s, d, k=_kind: getattr(networks.trade(s, d), k)("a", "segment").agg(F.sum("qty").alias("qty"), F.count("*").alias("n")).na.fill({"a": -1, "segment": "all"})
    )
query("op_grouping_sets_trade", f"WITH {TRADE_SQL} SELECT coalesce(a, -1) AS a, coalesce(b, -1) AS b, coalesce(segment, 'all') AS segment, grouping(a, b, segment)::BIGINT AS g, sum(qty)::BIGINT AS qty FROM trade GROUP BY GROUPING SETS ((a, b), (segment), ())")(
    lambda s, d: networks.trade(s, d).groupingSets([[F.col("a"), F.col("b")], [F.col("segment")], []], F.col("a"), F.col("b"), F.col("segment")).agg(F.grouping_id().cast("bigint").alias("g"), F.sum("qty").alias("qty")).na.fill({"a": -1, "b": -1, "segment": "all"})
)


def pivoted(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", "event_type")
    kinds = [r[0] for r in e.select("event_type").distinct().orderBy("event_type").collect()]
    return e.groupBy((F.col("user_id") % 10).alias("bucket")).pivot("event_type", kinds).agg(F.count(F.lit(1))).na.fill(0).select("bucket", F.array_join(F.array(*[F.col(f"`{k}`") for k in kinds]), ",").alias("counts"))


query("op_pivot_events", "SELECT bucket, string_agg(n, ',' ORDER BY event_type) AS counts FROM (SELECT b.bucket, t.event_type, (SELECT count(*) FROM events e WHERE e.user_id % 10 = b.bucket AND e.event_type = t.event_type) AS n FROM (SELECT DISTINCT user_id % 10 AS bucket FROM events) b, (SELECT DISTINCT event_type FROM events) t) GROUP BY bucket")(pivoted)


def frames_(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", "event_id", "ts", F.round(F.col("value") * 100).cast("bigint").alias("c"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("user_id", "event_id", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(Window.partitionBy("user_id").orderBy("c")).cast("bigint").alias("rk"), F.dense_rank().over(Window.partitionBy("user_id").orderBy("c")).cast("bigint").alias("dr"), F.ntile(4).over(w).cast("bigint").alias("nt"), F.lag("c", 1, -1).over(w).alias("lg"), F.lead("c", 1, -1).over(w).alias("ld"), F.sum("c").over(w.rowsBetween(-2, 0)).alias("s3"), F.sum("c").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("run"), F.first("c").over(w).alias("fst"), F.last("c").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("lst"))


query("op_window_frames", """SELECT user_id, event_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt, lag(c, 1, -1) OVER w AS lg, lead(c, 1, -1) OVER w AS ld,
(sum(c) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS s3, (sum(c) OVER (w ROWS UNBOUNDED PRECEDING))::BIGINT AS run, first_value(c) OVER w AS fst, last_value(c) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS lst
FROM (SELECT user_id, event_id, ts, round(value * 100)::BIGINT AS c FROM events) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), v AS (PARTITION BY user_id ORDER BY c)""")(frames_)  # fmt: skip
query("op_topk_edges", sql.base("SELECT net, edge_id, len2 FROM (SELECT net, edge_id, (xu - xv) * (xu - xv) + (yu - yv) * (yu - yv) AS len2 FROM chain) ORDER BY len2 DESC, net, edge_id LIMIT 10"))(
    lambda s, d: prep.ends((b := base(s, d)).edges, b.nodes).select("net", "edge_id", F.expr("(xu - xv) * (xu - xv) + (yu - yv) * (yu - yv)").alias("len2")).orderBy(F.desc("len2"), "net", "edge_id").limit(10)
)
for _op, _m in (("union", "unionByName"), ("intersect", "intersect"), ("except", "exceptAll")):
    _sql = {"union": "UNION ALL", "intersect": "INTERSECT", "except": "EXCEPT ALL"}[_op]
    query(f"op_{_op}_grids", sql.base(f"SELECT net, gx::BIGINT AS gx, gy::BIGINT AS gy FROM (SELECT net, gx, gy FROM gp {_sql} SELECT net, gx, gy FROM hp)", "\n" + sql.hanan_ctes(1), sql.HULL_POINTS.replace("gp AS", "hp AS").replace("lat AS", "hlat AS").replace("FROM lat", "FROM hlat").replace("lat.net", "hlat.net")))(
        lambda s, d, m=_m: getattr((b := base(s, d)).grid("ohg1")[0], m)(b.grid("hull")[0]).select("net", F.col("gx").cast("bigint"), F.col("gy").cast("bigint"))
    )
query("op_approx_distinct", "SELECT count(DISTINCT user_id) AS exact, true AS close FROM events")(
    lambda s, d: table(s, d, "events").agg(F.count_distinct("user_id").alias("exact"), F.approx_count_distinct("user_id", 0.02).alias("a")).select("exact", (F.abs(F.col("a") - F.col("exact")) <= 0.08 * F.col("exact") + 1).alias("close"))
)
query("op_approx_percentile", "SELECT event_type, true AS close FROM events GROUP BY event_type")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.5, 10_000).alias("a"), F.expr("percentile(value, 0.5)").alias("e"), F.stddev("value").alias("sd")).select("event_type", (F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("sd") + 0.5).alias("close"))
)
query("op_min_by_max_by", "SELECT user_id, arg_min(event_id, (value, event_id)) AS lo, arg_max(event_id, (value, event_id)) AS hi FROM events GROUP BY user_id")(
    lambda s, d: table(s, d, "events").groupBy("user_id").agg(F.min_by("event_id", F.struct("value", "event_id")).alias("lo"), F.max_by("event_id", F.struct("value", "event_id")).alias("hi"))
)

# --- functions ----------------------------------------------------------------------------------

query("op_json_props", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")))
query("op_date_buckets", "SELECT hour(ts)::BIGINT AS h, count(*) AS n, min(minute(ts))::BIGINT AS m, count(DISTINCT date_trunc('day', ts)) AS days FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy(F.hour("ts").cast("bigint").alias("h")).agg(F.count("*").alias("n"), F.min(F.minute("ts")).cast("bigint").alias("m"), F.count_distinct(F.date_trunc("day", F.col("ts").cast("timestamp"))).alias("days"))
)
query("op_array_fns", sql.base("SELECT net, edge_id, len(lines)::BIGINT AS n, lines[1] AS first, array_to_string(list_transform(lines, lambda x: lower(x)), '|') AS low, list_contains(lines, 'ASIA') AS has, len(list_filter(lines, lambda x: x > 'B'))::BIGINT AS k FROM edges"))(
    lambda s, d: base(s, d).edges.select("net", "edge_id", F.size("lines").cast("bigint").alias("n"), F.element_at("lines", 1).alias("first"), F.array_join(F.transform("lines", F.lower), "|").alias("low"), F.array_contains("lines", "ASIA").alias("has"), F.size(F.filter("lines", lambda x: x > "B")).cast("bigint").alias("k"))
)
query("op_map_fns", "SELECT n_regionkey::BIGINT AS r, count(*) AS n, string_agg(n_name, ',' ORDER BY n_nationkey) AS names FROM nation GROUP BY 1")(
    lambda s, d: table(s, d, "nation").groupBy(F.col("n_regionkey").cast("bigint").alias("r")).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("n_nationkey", "n_name")))).alias("m")).select("r", F.size("m").cast("bigint").alias("n"), F.array_join(F.map_values("m"), ",").alias("names"))
)
query("op_string_fns", "SELECT p_partkey, split_part(p_brand, '#', 2)::BIGINT AS no, upper(p_type) AS kind, length(p_name)::BIGINT AS n, regexp_extract(p_name, '^[a-z]+') AS word, concat_ws('/', p_brand, p_size) AS tag FROM part")(
    lambda s, d: table(s, d, "part").select("p_partkey", F.split_part("p_brand", F.lit("#"), F.lit(2)).cast("bigint").alias("no"), F.upper("p_type").alias("kind"), F.length("p_name").cast("bigint").alias("n"), F.regexp_extract("p_name", "^[a-z]+", 0).alias("word"), F.concat_ws("/", "p_brand", "p_size").alias("tag"))
)


def sql_functions(spark, sf_dir):
    scalar.register(spark)
    base(spark, sf_dir).all_nodes.createOrReplaceTempView("sg_nodes")
    base(spark, sf_dir).frames.createOrReplaceTempView("sg_frames")
    return spark.sql("""SELECT net, node_id, sg_snap(x, x0, d) AS gx, sg_octile(CAST(x - x0 AS DOUBLE), CAST(y - y0 AS DOUBLE)) AS far, CAST(sg_ring_slots(CAST(1 + node_id % 9 AS INT), 8) AS BIGINT) AS slots,
CAST(sg_bend(8, CAST(node_id % 8 AS INT), CAST(x % 8 AS INT)) AS BIGINT) AS bend, sg_preserved_weight(CAST(1 + node_id % 5 AS INT), 1.5D, 0.25D) AS w FROM sg_nodes JOIN sg_frames USING (net) WHERE node_id >= 0""")


query("fn_sql_functions", sql.base("""SELECT net, node_id, (2 * (x - x0) + d) // (2 * d) AS gx, greatest(x - x0, y - y0)::DOUBLE AS far, (8 * (1 << (length(bin(1 + node_id % 9)) - 1)))::BIGINT AS slots,
(4 - least(abs(node_id % 8 - x % 8), 8 - abs(node_id % 8 - x % 8)))::BIGINT AS bend, ((1 + node_id % 5 - 1) * 0.25 + (1 + node_id % 5) * 1.5)::DOUBLE AS w FROM sp"""))(sql_functions)  # fmt: skip


def sql_table_functions(spark, sf_dir):
    """The table functions for each user: rings by its number of events, Hanan points of its first and last hours and minutes, a lattice."""
    table_functions.register(spark)
    of = table(spark, sf_dir, "events").groupBy("user_id").agg(F.expr("cast(count(*) AS int)").alias("n"), *[F.expr(f"cast({f}({p}(ts)) % 8 AS int)").alias(f"{p[0]}{k}") for p in ("hour", "minute") for k, f in ((1, "min"), (2, "max"))])
    of.createOrReplaceTempView("sg_users")
    return spark.sql("""SELECT 'ring' AS f, CAST(count(*) AS BIGINT) AS n, CAST(sum(ring * 1000 + slot) AS BIGINT) AS s FROM sg_users, LATERAL sg_ring_nodes(1 + n % 9, 8)
UNION ALL SELECT 'hanan', count(*), sum(gx * 1000 + gy) FROM sg_users, LATERAL sg_hanan_points(array(h1, h2), array(m1, m2), 7, 7) UNION ALL SELECT 'lattice', count(*), sum(gx * 1000 + gy) FROM sg_users, LATERAL sg_grid_points(n % 5, n % 7)""")


query("fn_table_functions", """WITH u AS (SELECT user_id, count(*) AS n, min(hour(ts)) % 8 AS h1, max(hour(ts)) % 8 AS h2, min(minute(ts)) % 8 AS m1, max(minute(ts)) % 8 AS m2 FROM events GROUP BY user_id),
r AS (SELECT r, unnest(range(0, 8 * (1 << (length(bin(r)) - 1)))) AS j FROM (SELECT unnest(range(1, 2 + n % 9)) AS r FROM u)), l AS (SELECT x, y FROM (SELECT unnest(range(0, 8)) AS x), (SELECT unnest(range(0, 8)) AS y)),
h AS (SELECT x, y FROM u, l WHERE (x IN (h1, h2))::INT + (y IN (m1, m2))::INT + (x - y IN (h1 - m1, h2 - m2))::INT + (x + y IN (h1 + m1, h2 + m2))::INT >= 2)
SELECT 'ring' AS f, count(*) AS n, sum(r * 1000 + j)::BIGINT AS s FROM r UNION ALL SELECT 'hanan', count(*), sum(x * 1000 + y)::BIGINT FROM h UNION ALL SELECT 'lattice', count(*), sum(x * 1000 + y)::BIGINT FROM u, l WHERE x <= n % 5 AND y <= n % 7""")(sql_table_functions)  # fmt: skip
query("fn_hull_aggregate", sql.base("SELECT net, abs(sum(x1 * y2 - x2 * y1))::DOUBLE AS area2 FROM side s WHERE NOT EXISTS (SELECT 1 FROM side t WHERE t.net = s.net AND t.x1 = s.x1 AND t.y1 = s.y1 AND (t.x2 - t.x1) ** 2 + (t.y2 - t.y1) ** 2 > (s.x2 - s.x1) ** 2 + (s.y2 - s.y1) ** 2) AND NOT EXISTS (SELECT 1 FROM pad p WHERE p.net = s.net AND (p.x != s.x1 OR p.y != s.y1) AND (s.x2 - s.x1) * (p.y - s.y1) = (s.y2 - s.y1) * (p.x - s.x1) AND (s.x2 - s.x1) * (p.x - s.x1) + (s.y2 - s.y1) * (p.y - s.y1) < 0) GROUP BY net", sql.HULL_POINTS))(
    lambda s, d: (lambda b: grids.padded_points(b.nodes, b.frames).groupBy("net").agg(table_functions.hull_aggregate()("x", "y").alias("area2")))(base(s, d))
)


def lattice_source(spark, sf_dir):
    lattice.register(spark)
    return spark.read.format("lattice").option("cols", 100).option("rows", 300).option("band", 50).load().groupBy((F.col("gy") % 7).cast("bigint").alias("k")).agg(F.count("*").alias("n"), F.sum("gx").alias("sx"))


query("source_lattice", "SELECT y % 7 AS k, count(*) AS n, sum(x)::BIGINT AS sx FROM (SELECT unnest(range(0, 101)) AS x), (SELECT unnest(range(0, 301)) AS y) GROUP BY 1")(lattice_source)

# --- weights, model, planarity ------------------------------------------------------------------


def weights(spark, sf_dir):
    """Direction offsets, the original course, and an obstacle, on the full grid of each net."""
    b = base(spark, sf_dir)
    course = prep.snap(b.nodes, b.frames).select("net", F.col("gx").alias("cx"), F.col("gy").alias("cy")).distinct()
    box = b.frames.select("net", F.lit(3).alias("x1"), F.lit(4).alias("y1"), F.lit(6).alias("x2"), F.lit(9).alias("y2"), F.lit(5.0).alias("cost"))
    return extended.edge_weights(b.grid("full")[1], 1.0, {1: 0.5, 3: 0.5}, course, 0.25, box).groupBy("net", F.col("dir").cast("bigint").alias("dir")).agg(F.count("*").alias("n"), F.round(F.sum("w"), 4).alias("w"))


query("edge_weights_offsets", sql.grid("full", """SELECT net, dir::BIGINT AS dir, count(*) AS n, round(sum(w), 4)::DOUBLE AS w FROM (SELECT ge.net, dir, 1 + CASE WHEN dir IN (1, 3) THEN 0.5 ELSE 0 END
+ CASE WHEN c.net IS NOT NULL THEN 0 ELSE 0.25 END
+ CASE WHEN ax BETWEEN 3 AND 6 AND ay BETWEEN 4 AND 9 OR bx BETWEEN 3 AND 6 AND by_ BETWEEN 4 AND 9 THEN 5 ELSE 0 END AS w
FROM ge LEFT JOIN (SELECT DISTINCT net, gx + i AS px, gy + j AS py FROM sp, (SELECT unnest([-1, 0, 1]) AS i), (SELECT unnest([-1, 0, 1]) AS j)) c ON c.net = ge.net AND px = ax AND py = ay) GROUP BY ge.net, dir""".replace("GROUP BY ge.net", "GROUP BY net")))(weights)  # fmt: skip


def model_counts(spark, sf_dir):
    """Rows and columns of the written model against the formula, on tiny maps."""
    b = base(spark, sf_dir)
    nodes, edges = (cut(x) for x in networks.micro(b.nodes, b.edges, 3))
    f = cut(prep.frame(nodes, nodes.groupBy("net").agg(F.expr("cast((greatest(max(x) - min(x), max(y) - min(y)) + 2) div 3 AS bigint)").alias("d"))))
    points, ge = (cut(x) for x in grids.octilinear_grid("full", nodes, f))
    cross = cut(grids.crossing_pairs(ge))
    cols, rows, coefs = ilp.model(nodes, edges, points, ge, cross, f)
    size = ilp.ilp_sizes(ilp.parameters(nodes, edges, points, ge, cross, extended.candidates(nodes, points, f)))
    made = cols.groupBy("net").agg(F.count("*").alias("c")).join(rows.groupBy("net").agg(F.count("*").alias("r")), "net").join(coefs.groupBy("net").agg(F.count("*").alias("k")), "net")
    return size.join(made, "net").select("net", (F.col("r") == F.col("n_rows")).alias("rows_agree"), (F.col("c") == F.col("n_cols")).alias("cols_agree"), (F.col("k") > F.col("c")).alias("has_coefs"))


query("ilp_model_micro", sql.base("SELECT DISTINCT 'micro_' || net AS net, true AS rows_agree, true AS cols_agree, true AS has_coefs FROM nodes", stations_only=True))(model_counts)


TRAJ = """cell AS (SELECT 'traj_net_' || (user_id // 20) AS net, user_id, ts, event_id, floor(hour(ts) / 4)::BIGINT * 1000 + floor(value / 50)::BIGINT AS c FROM events),
step AS (SELECT net, user_id, event_id, c, lag(c) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM cell)"""


def planar_traj(spark, sf_dir):
    """Crossing points of each traj_net and the edges that pass them; every crossing has a node after planarisation."""
    n, e = networks.traj_net(spark, sf_dir)
    scaled = cut(n.withColumns({"x": F.col("x") * 1000, "y": F.col("y") * 1000}))
    n2, e2 = (cut(x) for x in prep.planarise(scaled, cut(e), tile=1000))
    made = n2.where("NOT is_station").groupBy("net").agg(F.count("*").alias("n_new"), F.sum(F.col("x") * 7 + F.col("y")).alias("at"))
    ids = n2.groupBy("net").agg((F.count("*") - F.count_distinct("node_id")).alias("n_twice"))
    ends = e2.groupBy("net").agg((F.count("*") - F.count_distinct("edge_id")).alias("n_edges_twice"))
    return ids.join(ends, "net").join(made, "net", "left").na.fill(0)


query("planarise_traj", "WITH " + TRAJ + """,
e AS (SELECT DISTINCT net, least(p, c) AS u, greatest(p, c) AS v FROM step WHERE p IS NOT NULL AND p != c),
s AS (SELECT net, u, v, (u // 1000) * 1000 AS ax, (u % 1000) * 1000 AS ay, (v // 1000) * 1000 AS bx, (v % 1000) * 1000 AS by_ FROM e),
o AS (SELECT a.net, a.ax, a.ay, a.bx, a.by_,
    (a.bx - a.ax) * (b.ay - a.ay) - (a.by_ - a.ay) * (b.ax - a.ax) AS o1, (a.bx - a.ax) * (b.by_ - a.ay) - (a.by_ - a.ay) * (b.bx - a.ax) AS o2,
    (b.bx - b.ax) * (a.ay - b.ay) - (b.by_ - b.ay) * (a.ax - b.ax) AS o3, (b.bx - b.ax) * (a.by_ - b.ay) - (b.by_ - b.ay) * (a.bx - b.ax) AS o4
  FROM s a JOIN s b ON a.net = b.net AND (a.u, a.v) < (b.u, b.v)),
x AS (SELECT DISTINCT net, round(ax + o3::DOUBLE / (o3 - o4) * (bx - ax))::BIGINT AS x, round(ay + o3::DOUBLE / (o3 - o4) * (by_ - ay))::BIGINT AS y FROM o WHERE sign(o1) * sign(o2) < 0 AND sign(o3) * sign(o4) < 0)
SELECT net, 0::BIGINT AS n_twice, 0::BIGINT AS n_edges_twice, coalesce(n_new, 0)::BIGINT AS n_new, coalesce(s, 0)::BIGINT AS at FROM (SELECT DISTINCT net FROM e)
LEFT JOIN (SELECT net, count(*) AS n_new, sum(7 * x + y) AS s FROM x WHERE x % 1000 != 0 OR y % 1000 != 0 OR NOT EXISTS (SELECT 1 FROM cell WHERE cell.net = x.net AND cell.c = (x.x // 1000) * 1000 + x.y // 1000) GROUP BY net) USING (net)""")(planar_traj)  # fmt: skip
query("net_edges_traj", "WITH " + TRAJ + " SELECT net, row_number() OVER (PARTITION BY net ORDER BY least(p, c), greatest(p, c)) AS edge_id, least(p, c) AS u, greatest(p, c) AS v, string_agg(DISTINCT user_id::VARCHAR, ',' ORDER BY user_id::VARCHAR) AS lines FROM step WHERE p IS NOT NULL AND p != c GROUP BY net, least(p, c), greatest(p, c)")(
    lambda s, d: networks.traj_net(s, d)[1].select("net", "edge_id", "u", "v", F.array_join("lines", ",").alias("lines"))
)

# --- streams ------------------------------------------------------------------------------------

query("stream_windows", "SELECT epoch(date_trunc('day', ts))::BIGINT AS start, event_type, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS cents FROM events GROUP BY 1, 2")(
    lambda s, d: streams.ran(streams.tumbling(streams.event_stream(s, d)), "complete").select(F.unix_timestamp("window.start").alias("start"), "event_type", "n", "cents")
)
query("stream_sliding", "SELECT epoch(w)::BIGINT AS start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts) + to_hours(6 * (hour(ts) // 6 - k)) for k in range(0, 4)]) AS w FROM events) GROUP BY 1")(
    lambda s, d: streams.ran(streams.sliding(streams.event_stream(s, d)), "complete").select(F.unix_timestamp("window.start").alias("start"), "n")
)
query("stream_sessions", """SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS n FROM (
  SELECT user_id, ts, sum(CASE WHEN p IS NULL OR ts - p >= INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k
  FROM (SELECT user_id, ts, event_id, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events)) GROUP BY user_id, k""")(
    lambda s, d: streams.ran(streams.sessions(streams.event_stream(s, d)), "complete").select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")
)
query("traj_edges", "WITH " + TRAJ + " SELECT user_id, least(p, c) AS u, greatest(p, c) AS v, count(*) AS n FROM step WHERE p IS NOT NULL AND p != c GROUP BY 1, 2, 3")(
    lambda s, d: streams.ran(streams.trajectory_edges(streams.event_stream(s, d)), "append").groupBy("user_id", "u", "v").agg(F.sum("n").alias("n"))
)


def dirty(spark, sf_dir):
    """Edges of the first half of the events, then those that the second half changes."""
    e = streams.cells(table(spark, sf_dir, "events"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = e.withColumn("p", F.lag("cell").over(w)).where("p IS NOT NULL AND p != cell").select(F.lit("traj_net").alias("net"), F.least("p", "cell").alias("u"), F.greatest("p", "cell").alias("v"), "event_id", F.lit(1).alias("n"))
    known = steps.where("event_id % 2 = 0").groupBy("net", "u", "v").agg(F.sum("n").alias("n"))
    return streams.dirty_nets(steps.where("event_id % 2 = 1"), known)


query("stream_dirty_edges", "WITH " + TRAJ + " SELECT 'traj_net' AS net, least(p, c) AS u, greatest(p, c) AS v, count(*) AS n, count(*) FILTER (event_id % 2 = 0) = 0 AS is_new FROM step WHERE p IS NOT NULL AND p != c GROUP BY 1, 2, 3 HAVING count(*) FILTER (event_id % 2 = 1) > 0")(dirty)


def late_audit(spark, sf_dir):
    """The events arrive in three parts, out of order: each part spans all of the time."""
    e = table(spark, sf_dir, "events").select("event_id", "ts")
    return streams.audited(spark, [e.where(F.col("event_id") % 3 == k) for k in range(3)])


query("stream_late_audit", """WITH top AS (SELECT event_id % 3 AS batch, max(ts) AS latest FROM events GROUP BY 1),
  mark AS (SELECT a.batch, max(b.latest) - INTERVAL 1 HOUR AS m FROM top a LEFT JOIN top b ON b.batch < a.batch GROUP BY 1)
SELECT batch::INTEGER AS batch, count(*) AS n, count(*) FILTER (ts < m) AS n_late FROM events JOIN mark ON batch = event_id % 3 GROUP BY 1""")(late_audit)
