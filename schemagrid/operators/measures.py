"""Costs recounted from images, validity of images, and accuracy measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def approx_error(theta: Column, reference: Column) -> Column:
    return theta / reference - 1


def image_nodes(results: DataFrame) -> DataFrame:
    return results.select("net", "grid", "solver", "seed", F.inline("image"))


def image_paths(results: DataFrame) -> DataFrame:
    """(net, grid, solver, seed, edge_id, gids, cost)."""
    return results.select("net", "grid", "solver", "seed", F.inline(F.transform("paths", lambda p: F.struct(p["edge_id"].alias("edge_id"), p["gids"].alias("gids"), p["cost"].alias("cost")))))


def path_steps(results: DataFrame) -> DataFrame:
    """(.., edge_id, k, a, b): steps of all paths."""
    p = image_paths(results)
    return p.select("net", "grid", "solver", "seed", "edge_id", F.posexplode(F.arrays_zip(F.expr("slice(gids, 1, size(gids) - 1)").alias("a"), F.expr("slice(gids, 2, size(gids) - 1)").alias("b"))).alias("k", "s")).select("net", "grid", "solver", "seed", "edge_id", "k", "s.a", "s.b")


def not_injective(results: DataFrame) -> DataFrame:
    """Grid points that hold more than one node."""
    return image_nodes(results).groupBy("net", "grid", "solver", "seed", "gid").agg(F.count("*").alias("n")).where("n > 1")


def shared_points(results: DataFrame) -> DataFrame:
    """Grid points inside one path that another path passes or a node stands on."""
    inner = image_paths(results).select("net", "grid", "solver", "seed", F.explode(F.expr("slice(gids, 2, greatest(size(gids) - 2, 0))")).alias("gid"))
    at = inner.unionByName(image_nodes(results).select("net", "grid", "solver", "seed", "gid"))
    return at.groupBy("net", "grid", "solver", "seed", "gid").agg(F.count("*").alias("n")).where("n > 1")


def off_grid(steps: DataFrame) -> DataFrame:
    """Steps that are no grid edges; steps: those of all paths with the grid edges they take (``plans.lattices.stepped``)."""
    return steps.where("w IS NULL")


def wrong_ends(results: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges whose path does not join the images of their ends."""
    at = image_nodes(results).select("net", "grid", "solver", "seed", "node_id", "gid")
    p = image_paths(results).join(edges.select("net", "edge_id", "u", "v"), ["net", "edge_id"])
    for k in "uv":
        p = p.join(at.select("net", "grid", "solver", "seed", F.col("node_id").alias(k), F.col("gid").alias(f"g{k}")), ["net", "grid", "solver", "seed", k])
    return p.where("gids[0] != gu OR element_at(gids, -1) != gv")


def leaving(results: DataFrame, edges: DataFrame) -> DataFrame:
    """(.., node_id, edge_id, t): the direction in the plane in which each path leaves the node at either of its ends."""
    run = ["net", "grid", "solver", "seed"]
    p = results.select(*run, F.inline("paths")).join(edges.select("net", "edge_id", "u", "v"), ["net", "edge_id"])
    first = F.atan2(F.col("ys")[1] - F.col("ys")[0], F.col("xs")[1] - F.col("xs")[0])
    last = F.atan2(F.element_at("ys", -2) - F.element_at("ys", -1), F.element_at("xs", -2) - F.element_at("xs", -1))
    return p.select(*run, "edge_id", F.inline(F.array(F.struct(F.col("u").alias("node_id"), F.round(first, 6).alias("t")), F.struct(F.col("v").alias("node_id"), F.round(last, 6).alias("t")))))


def broken_order(results: DataFrame, around: DataFrame, edges: DataFrame) -> DataFrame:
    """Nodes around which the paths do not stand in the input's order, up to a turn; two paths must only leave apart.

    Compared by the directions in the plane in which the paths leave; going once round makes exactly one descent.
    """
    rows = leaving(results, edges).join(around.select("net", "node_id", "edge_id", "pos"), ["net", "node_id", "edge_id"])
    ring = rows.groupBy("net", "grid", "solver", "seed", "node_id").agg(F.array_sort(F.collect_list(F.struct("pos", "t"))).alias("r")).where("size(r) >= 2")
    drops = F.expr("size(filter(transform(r, (x, i) -> x.t >= r[(i + 1) % size(r)].t), x -> x))")
    return ring.where(drops != 1)


def crossing_uses(used: DataFrame) -> DataFrame:
    """(net, grid, solver, seed, bad): pairs of used octilinear grid edges that cross between grid points.

    used: (.., l, h), used grid edges by the ids of their ends, each once. Two edges cross iff they have different directions and share
    a place within, in half steps (as in ``grids.crossing_pairs``); pairs at a place are counted by direction.
    """
    run = ["net", "grid", "solver", "seed"]
    at = used.select(*run, *[F.expr(e).alias(n) for n, e in (("ax", "shiftright(l, 22)"), ("ay", "(l & 4194303) - 2097152"), ("bx", "shiftright(h, 22)"), ("by", "(h & 4194303) - 2097152"))])
    at = at.select(*run, "ax", "ay", F.expr("bx - ax").alias("dx"), F.expr("by - ay").alias("dy")).withColumn("span", F.expr("greatest(abs(dx), abs(dy))"))
    kind = F.expr("CASE WHEN dy = 0 THEN 0 WHEN dx = 0 THEN 2 WHEN dx * dy > 0 THEN 1 ELSE 3 END")
    places = at.select(*run, "ax", "ay", kind.alias("dir"), F.expr("dx div span").alias("sx"), F.expr("dy div span").alias("sy"), F.explode(F.expr("sequence(1, 2 * span - 1)")).alias("k"))
    counts = places.groupBy(*run, F.expr("2 * ax + k * sx").alias("hx"), F.expr("2 * ay + k * sy").alias("hy")).agg(F.count("*").alias("n"), *[F.count_if(F.col("dir") == d).alias(f"n{d}") for d in range(4)])
    return counts.select(*run, F.expr("(n * n - n0 * n0 - n1 * n1 - n2 * n2 - n3 * n3) div 2").alias("bad")).where("bad > 0")


def recounted_violations(results: DataFrame, around: DataFrame, edges: DataFrame, crossings: bool = False) -> DataFrame:
    """(net, grid, solver, seed, bad): points and grid edges used more than once, crossing pairs in use, broken orders.

    ``crossings``: whether edges of the grids can cross between points, as octilinear ones do.
    """
    run = ["net", "grid", "solver", "seed"]
    inner = image_paths(results).select(*run, F.explode(F.expr("slice(gids, 2, greatest(size(gids) - 2, 0))")).alias("gid"))
    points = inner.unionByName(image_nodes(results).select(*run, "gid")).groupBy(*run, "gid").agg((F.count("*") - 1).alias("bad"))
    steps = path_steps(results).select(*run, F.least("a", "b").alias("l"), F.greatest("a", "b").alias("h"))
    used = steps.groupBy(*run, "l", "h").agg((F.count("*") - 1).alias("bad"))
    bad = points.select(*run, "bad").unionByName(used.select(*run, "bad")).unionByName(broken_order(results, around, edges).select(*run, F.lit(1).cast("bigint").alias("bad")))
    if crossings:
        bad = bad.unionByName(crossing_uses(used))
    return results.select(*run).join(bad.groupBy(*run).agg(F.sum("bad").alias("bad")), run, "left").select(*run, F.coalesce("bad", F.lit(0)).alias("bad"))


def recounted_cost(results: DataFrame, steps: DataFrame, placed: DataFrame, ports: int, bends: tuple[float, ...], w_disp: float = 1.0) -> DataFrame:
    """(net, grid, solver, seed, cost): weights and bends of all paths and the displacements, from the grid edges of the steps and the nodes' positions.

    steps: as in ``off_grid``; placed: (net, node_id, px, py) in cells. Null if a path or an image is missing.
    """
    run = ["net", "grid", "solver", "seed"]
    gap = f"least(abs(pa - come), {ports} - abs(pa - come))"
    bend = F.when(F.col("come").isNull(), 0.0).otherwise(F.element_at(F.array(*[F.lit(float(c)) for c in bends]), F.expr(f"{ports // 2} - {gap} + 1")))
    paths = steps.groupBy(*run).agg(F.when(F.count("w") == F.count("*"), F.sum(F.col("w") + bend)).alias("paths"))
    at = image_nodes(results).join(placed, ["net", "node_id"], "left")
    moved = at.groupBy(*run).agg(F.when(F.count("px") == F.count("*"), F.sum(F.hypot(F.col("x") - F.col("px"), F.col("y") - F.col("py")))).alias("moved"))
    return results.select(*run).join(paths, run, "left").join(moved, run, "left").select(*run, (F.col("paths") + w_disp * F.col("moved")).alias("cost"))


def quality(results: DataFrame) -> DataFrame:
    """Bends, length, displacement, fewest steps of a path, and the least distance of two stations of each image.

    Stations meet on tiles as wide as ``near`` cells; farther apart than that the distance is null.
    """
    run, near = ["net", "grid", "layout", "solver", "seed"], 4
    at = results.select(*run, F.inline("image")).select(*run, "node_id", "x", "y", F.floor(F.col("x") / near).alias("tx"), F.floor(F.col("y") / near).alias("ty"))
    look = at.select(*run, F.col("node_id").alias("other"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.explode(F.expr("sequence(tx - 1, tx + 1)")).alias("tx"), "ty").select(*run, "other", "ox", "oy", "tx", F.explode(F.expr("sequence(ty - 1, ty + 1)")).alias("ty"))
    apart = at.join(look, [*run, "tx", "ty"]).where("node_id < other").groupBy(*run).agg(F.round(F.min(F.hypot(F.col("x") - F.col("ox"), F.col("y") - F.col("oy"))), 6).alias("d")).select(*run, F.when(F.col("d") <= near, F.col("d")).alias("node_distance"))
    out = results.select(*run, "bends", "length", "disp", F.expr("array_min(transform(paths, p -> size(p.gids) - 1))").alias("fewest_steps"))
    return out.join(apart, run, "left")
