"""Ports, sink and bend edges, weights and candidates of a base grid."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import BEND_COSTS, LAYOUT_DEGREE, RADIUS


def key(x: str, y: str):
    """One number for a grid point of a net; coordinates lie within +-2**20."""
    return F.expr(f"cast({x} AS bigint) * 4194304 + {y} + 2097152")


def ports(edges: DataFrame, directions: int = 8) -> DataFrame:
    """(net, gid, port, other, span, w): one port at either end of each edge; a port is the direction of its edge.

    For orthoradial edges (dir 0 outwards, 1 along the ring) ports are 0 out, 1 on, 2 in, 3 back.
    """
    w = F.col("w") if "w" in edges.columns else F.col("span").cast("double")
    e = edges.select("net", key("ax", "ay").alias("a"), key("bx", "by").alias("b"), "dir", "span", w.alias("w"))
    back = F.expr(f"cast((dir + {directions // 2}) % {directions} AS int)")
    return e.select("net", "span", "w", F.inline(F.array(F.struct(F.col("a").alias("gid"), F.col("dir").cast("int").alias("port"), F.col("b").alias("other")), F.struct(F.col("b").alias("gid"), back.alias("port"), F.col("a").alias("other"))))).select("net", "gid", "port", "other", "span", "w")


def steps_between(n: int, p: str = "p", q: str = "q"):
    """Steps from going straight on: 0 if the two ports are opposite, n/2 - 1 if they are neighbours."""
    return F.expr(f"cast({n // 2} - least(abs({p} - {q}), {n} - abs({p} - {q})) AS int)")


def bend_shift(costs: tuple[float, ...], n: int) -> float:
    """What to add to every bend (and take from every grid edge) so that no two bends at a node undercut a third.

    A path of k grid edges has k - 1 bends, so all whole paths change by the same amount.
    """

    def cost(p: int, q: int) -> float:
        gap = min(abs(p - q), n - abs(p - q))
        return costs[n // 2 - gap]

    return max(0.0, max(cost(a, c) - cost(a, b) - cost(b, c) for a, b, c in product(range(n), repeat=3) if len({a, b, c}) == 3))


def bend_shift_of(costs: str, n: int):
    """``bend_shift`` of a column of cost tables."""
    steps = lambda p, q: n // 2 - min(abs(p - q), n - abs(p - q))
    triples = sorted({(steps(a, c), steps(a, b), steps(b, c)) for a, b, c in product(range(n), repeat=3) if len({a, b, c}) == 3})
    at = F.col(costs)
    return F.greatest(F.lit(0.0), *[at[x] - at[y] - at[z] for x, y, z in triples])


def bend_edges(port_rows: DataFrame, layout: str = "octi", shift: float | None = None) -> DataFrame:
    """(net, gid, p, q, steps, w): pairs of ports at one grid point; a point has at most eight."""
    n, costs = LAYOUT_DEGREE[layout], BEND_COSTS[layout]
    shift = bend_shift(costs, n) if shift is None else shift
    a, b = (port_rows.select("net", "gid", F.col("port").alias(k)) for k in "pq")
    table = F.array(*[F.lit(c + shift) for c in costs])
    at = a.join(b, ["net", "gid"]).where("p < q").withColumn("steps", steps_between(n))
    return at.select("net", "gid", "p", "q", "steps", F.element_at(table, F.col("steps") + 1).alias("w"))


def extended(points: DataFrame, edges: DataFrame, layout: str = "octi") -> tuple[DataFrame, DataFrame]:
    """(xnodes, xedges): a hub and a port for each edge at every point; sink, bend and grid edges.

    xnodes: net, gid, port (-1 is the hub). xedges: net, kind, a, pa, b, pb, w, with the shift in bend and grid edges.
    """
    n = LAYOUT_DEGREE[layout]
    shift = bend_shift(BEND_COSTS[layout], n)
    p = ports(edges, n)
    hubs = points.select("net", key("gx", "gy").alias("gid"), F.lit(-1).alias("port"))
    sinks = p.select("net", F.lit("sink").alias("kind"), F.col("gid").alias("a"), F.lit(-1).alias("pa"), F.col("gid").alias("b"), F.col("port").alias("pb"), F.lit(0.0).alias("w"))
    bends = bend_edges(p, layout).select("net", F.lit("bend").alias("kind"), F.col("gid").alias("a"), F.col("p").alias("pa"), F.col("gid").alias("b"), F.col("q").alias("pb"), "w")
    w = F.col("w") if "w" in edges.columns else F.col("span") * F.lit(1.0) + (F.col("span") - 1) * F.lit(BEND_COSTS[layout][0])
    grid = edges.select("net", F.lit("grid").alias("kind"), key("ax", "ay").alias("a"), F.col("dir").cast("int").alias("pa"), key("bx", "by").alias("b"), F.expr(f"cast((dir + {n // 2}) % {n} AS int)").alias("pb"), (w - F.lit(shift)).alias("w"))
    return hubs.unionByName(p.select("net", "gid", "port")), sinks.unionByName(bends).unionByName(grid)


def grid_size(points: DataFrame, edges: DataFrame, directions: int = 8) -> DataFrame:
    """(net, n, m, xn, xm): points and edges, plain and extended: n + 2m nodes; sinks, bends and grid edges."""
    p = ports(edges, directions)
    bends = p.groupBy("net", "gid").agg(F.count("*").alias("deg")).groupBy("net").agg(F.sum(F.expr("deg * (deg - 1) div 2")).alias("bends"), F.expr("sum(deg) div 2").alias("m"))
    return points.groupBy("net").agg(F.count("*").alias("n")).join(bends, "net", "left").select("net", "n", F.coalesce("m", F.lit(0)).alias("m"), F.expr("n + 2 * coalesce(m, 0)").alias("xn"), F.expr("3 * coalesce(m, 0) + coalesce(bends, 0)").alias("xm"))


def preserve_cost(edges: DataFrame, unit: DataFrame | None = None, c180: float = 0.0, unit_weight: float = 1.0) -> DataFrame:
    """Edges with w such that a path costs what its counterpart in the full grid does.

    An edge of n units costs (n - 1) * c180 plus the weights of the unit edges it stands for: n times the uniform
    weight, or the sum over ``unit`` (net, ax, ay, dir, w; each unit edge once, named by either end as in ``edges``).
    """
    from ..schema import OCTI

    if unit is None:
        return edges.withColumn("w", F.round((F.col("span") - 1) * F.lit(c180) + F.col("span") * F.lit(unit_weight), 6))
    step = F.create_map(*[x for k in range(4) for x in (F.lit(k), F.array(F.lit(OCTI[k][0]), F.lit(OCTI[k][1])))])
    cols = ["net", "ax", "ay", "bx", "by", "dir", "span"]
    parts = edges.select(*cols, step[F.col("dir")].alias("s"), F.explode(F.expr("sequence(0, span - 1)")).alias("k"))
    parts = parts.select(*cols, F.expr("ax + k * s[0]").alias("ux"), F.expr("ay + k * s[1]").alias("uy"))
    u = unit.select("net", F.col("ax").alias("ux"), F.col("ay").alias("uy"), "dir", F.col("w").alias("uw"))
    return parts.join(u, ["net", "ux", "uy", "dir"]).groupBy(*cols).agg(F.round(F.sum("uw") + (F.first("span") - 1) * F.lit(c180), 6).alias("w"))


def edge_weights(edges: DataFrame, base: float = 1.0, dir_offset: dict[int, float] | None = None, course: DataFrame | None = None, course_weight: float = 0.0, obstacles: DataFrame | None = None) -> DataFrame:
    """Edges with w: the base, offsets by direction, by distance from the original course, and around obstacles.

    ``course``: (net, cx, cy), lattice points on the straight courses; an edge that touches none of their 3 x 3
    surroundings costs course_weight more for each unit. ``obstacles``: (net, x1, y1, x2, y2, cost), boxes of lattice points.
    Both are found by joins on tiles, never by comparing all pairs.
    """
    off = F.create_map(*[x for k in range(4) for x in (F.lit(k), F.lit(float((dir_offset or {}).get(k, 0.0))))])
    out = edges.withColumn("w", (F.lit(base) + off[F.col("dir")]) * F.col("span"))
    if course is not None and course_weight:
        near = course.select("net", F.explode(F.expr("sequence(cx - 1, cx + 1)")).alias("ax"), "cy").select("net", "ax", F.explode(F.expr("sequence(cy - 1, cy + 1)")).alias("ay")).distinct().withColumn("near", F.lit(True))
        out = out.join(near, ["net", "ax", "ay"], "left").withColumn("w", F.col("w") + F.when(F.col("near").isNull(), F.lit(course_weight) * F.col("span")).otherwise(0.0)).drop("near")
    if obstacles is not None:
        cells = obstacles.select("net", "cost", F.explode(F.expr("sequence(x1, x2)")).alias("ax"), "y1", "y2").select("net", "cost", "ax", F.explode(F.expr("sequence(y1, y2)")).alias("ay"))
        hit = [cells.select("net", F.col("ax").alias(f"{k}x"), F.col("ay").alias(f"{k}y"), F.col("cost").alias(f"c{k}")).groupBy("net", f"{k}x", f"{k}y").agg(F.max(f"c{k}").alias(f"c{k}")) for k in "ab"]
        out = out.join(hit[0], ["net", "ax", "ay"], "left").join(hit[1], ["net", "bx", "by"], "left")
        out = out.withColumn("w", F.col("w") + F.coalesce(F.greatest("ca", "cb"), F.lit(0.0))).drop("ca", "cb")
    return out.withColumn("w", F.round("w", 6))


def w_inf(xedges: DataFrame) -> DataFrame:
    """(net, w_inf): more than any path over compliant edges can cost, as a simple path uses each edge once."""
    return xedges.groupBy("net").agg(F.round(1 + F.sum(F.abs("w")), 6).alias("w_inf"))


def candidates(nodes: DataFrame, points: DataFrame, frames: DataFrame, radius: float = RADIUS, w_disp: float = 1.0) -> DataFrame:
    """(net, node_id, gx, gy, disp): grid points within ``radius`` cells of each node, and the displacement cost.

    Points and nodes meet on tiles as wide as the radius; each node looks at nine of them. Squared distances are integers, in
    units of the nodes' positions, so that the radius cuts exactly.
    """
    tile = max(1, int(radius + 0.999))
    at = nodes.join(frames, "net").select("net", "node_id", "d", (F.col("x") - F.col("x0")).alias("rx"), (F.col("y") - F.col("y0")).alias("ry"))
    near = lambda c: f"sequence(cast(floor({c} / (d * {tile})) AS int) - 1, cast(floor({c} / (d * {tile})) AS int) + 1)"
    look = at.select("*", F.explode(F.expr(near("rx"))).alias("tx")).select("*", F.explode(F.expr(near("ry"))).alias("ty"))
    tiled = points.select("net", "gx", "gy", F.expr(f"cast(floor(gx / {tile}) AS int)").alias("tx"), F.expr(f"cast(floor(gy / {tile}) AS int)").alias("ty"))
    far = F.expr("(gx * d - rx) * (gx * d - rx) + (gy * d - ry) * (gy * d - ry)")
    found = look.join(tiled, ["net", "tx", "ty"]).withColumn("far", far).where(F.col("far") <= F.lit(radius * radius) * F.col("d") * F.col("d"))
    return found.select("net", "node_id", "gx", "gy", F.round(F.sqrt(F.col("far").cast("double")) / F.col("d") * w_disp, 6).alias("disp"))
