"""Drawings: polylines of paths, merged where straight, with stops put back, as WKT and SVG."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MERGED = """
filter(transform(poly, (p, i) -> struct(p AS p, i = 0 OR i = size(poly) - 1 OR
  abs((p.x - poly[i - 1].x) * (poly[i + 1].y - p.y) - (p.y - poly[i - 1].y) * (poly[i + 1].x - p.x)) > 1e-9 AS keep)), s -> s.keep).p"""


def draw(results: DataFrame, edges: DataFrame, merge: bool = True) -> DataFrame:
    """(net, grid, solver, edge_id, lines, poly): one polyline for each edge of an image."""
    p = results.select("net", "grid", "solver", F.inline("paths"))
    poly = F.transform(F.arrays_zip("xs", "ys"), lambda s: F.struct(F.round(s["xs"], 6).alias("x"), F.round(s["ys"], 6).alias("y")))
    out = p.select("net", "grid", "solver", "edge_id", poly.alias("poly")).join(edges.select("net", "edge_id", "lines"), ["net", "edge_id"])
    return out.withColumn("poly", F.expr(MERGED)) if merge else out


def with_arcs(drawing: DataFrame, centres: DataFrame, steps: int = 6) -> DataFrame:
    """Drawings with each segment along a ring bent into an arc of ``steps`` parts; centres: (net, ox, oy).

    A segment lies along a ring if both of its ends are equally far from the centre; it goes the shorter way round.
    To be used on drawings that are not merged (``draw(..., merge=False)``), where each segment is one grid edge.
    """
    r = lambda p: f"sqrt(power({p}.x - ox, 2) + power({p}.y - oy, 2))"
    t = lambda p: f"atan2({p}.y - oy, {p}.x - ox)"
    turn = f"(pmod({t('poly[i + 1]')} - {t('poly[i]')} + 3 * pi(), 2 * pi()) - pi())"
    arc = f"transform(sequence(0, {steps - 1}), k -> struct(round(ox + {r('poly[i]')} * cos({t('poly[i]')} + k * {turn} / {steps}), 6) AS x, round(oy + {r('poly[i]')} * sin({t('poly[i]')} + k * {turn} / {steps}), 6) AS y))"
    ring = f"abs({r('poly[i]')} - {r('poly[i + 1]')}) < 1e-4 AND {r('poly[i]')} > 1e-4"
    parts = f"flatten(transform(sequence(0, size(poly) - 2), i -> CASE WHEN {ring} THEN {arc} ELSE array(struct(poly[i].x AS x, poly[i].y AS y)) END))"
    return drawing.join(F.broadcast(centres), "net").withColumn("poly", F.expr(f"concat({parts}, array(element_at(poly, -1)))")).select(*drawing.columns)


def reinsert_contracted(drawing: DataFrame, contracted: DataFrame) -> DataFrame:
    """(net, grid, solver, edge_id, node_id, x, y): contracted nodes at equal distances along the polyline.

    contracted: (net, edge_id, node_id, pos), pos from 1 along the edge.
    """
    n = contracted.groupBy("net", "edge_id").agg(F.count("*").alias("n"))
    seg = F.expr("transform(sequence(1, size(poly) - 1), i -> sqrt(power(poly[i].x - poly[i - 1].x, 2) + power(poly[i].y - poly[i - 1].y, 2)))")
    d = drawing.withColumn("seg", seg).withColumn("total", F.aggregate("seg", F.lit(0.0), lambda a, x: a + x))
    at = d.join(contracted, ["net", "edge_id"]).join(n, ["net", "edge_id"]).withColumn("want", F.col("total") * F.col("pos") / (F.col("n") + 1))
    upto = F.expr("transform(sequence(0, size(seg)), i -> aggregate(slice(seg, 1, i), 0D, (a, x) -> a + x))")
    at = at.withColumn("upto", upto).withColumn("k", F.expr("greatest(1, size(filter(upto, u -> u <= want + 1e-12)))")).withColumn("k", F.least("k", F.size("seg")))
    t = "(CASE WHEN seg[k - 1] = 0 THEN 0 ELSE (want - upto[k - 1]) / seg[k - 1] END)"
    return at.select("net", "grid", "solver", "edge_id", "node_id", *[F.round(F.expr(f"poly[k - 1].{c} + {t} * (poly[k].{c} - poly[k - 1].{c})"), 6).alias(c) for c in "xy"])


def to_wkt(drawing: DataFrame) -> DataFrame:
    points = F.transform("poly", lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string")))
    return drawing.select("net", "grid", "solver", "edge_id", "lines", F.concat(F.lit("LINESTRING ("), F.array_join(points, ", "), F.lit(")")).alias("wkt"))


def to_svg(drawing: DataFrame, cell: int = 20) -> DataFrame:
    """(net, grid, solver, svg): one text for each map, a polyline for each edge; as long as the map is large."""
    points = F.transform("poly", lambda p: F.concat_ws(",", F.round(p["x"] * cell, 1).cast("string"), F.round(-p["y"] * cell, 1).cast("string")))
    colour = F.concat(F.lit("hsl("), F.pmod(F.xxhash64(F.array_join("lines", ",")), F.lit(360)).cast("string"), F.lit(",70%,45%)"))
    line = F.concat(F.lit('<polyline fill="none" stroke-width="4" stroke="'), colour, F.lit('" points="'), F.array_join(points, " "), F.lit('"/>'))
    xs, ys = F.flatten(F.collect_list(F.transform("poly", lambda p: p["x"]))), F.flatten(F.collect_list(F.transform("poly", lambda p: p["y"])))
    m = drawing.withColumn("line", line).groupBy("net", "grid", "solver").agg(F.array_sort(F.collect_list("line")).alias("ls"), F.array_min(xs).alias("x1"), F.array_max(xs).alias("x2"), F.array_min(ys).alias("y1"), F.array_max(ys).alias("y2"))
    box = F.concat_ws(" ", *[F.round(c, 1).cast("string") for c in ((F.col("x1") - 1) * cell, (-F.col("y2") - 1) * cell, (F.col("x2") - F.col("x1") + 2) * cell, (F.col("y2") - F.col("y1") + 2) * cell)])
    return m.select("net", "grid", "solver", F.concat(F.lit('<svg xmlns="http://www.w3.org/2000/svg" viewBox="'), box, F.lit('">'), F.array_join("ls", ""), F.lit("</svg>")).alias("svg"))


def insert_crossing_nodes(results: DataFrame) -> DataFrame:
    """(net, grid, solver, seed, gid, x, y, edge_ids): non-station nodes where paths meet, so that lines can be ordered there."""
    inner = results.select("net", "grid", "solver", "seed", F.inline("paths")).select("net", "grid", "solver", "seed", "edge_id", F.explode(F.expr("slice(arrays_zip(gids, xs, ys), 2, greatest(size(gids) - 2, 0))")).alias("p"))
    at = inner.groupBy("net", "grid", "solver", "seed", F.col("p.gids").alias("gid")).agg(F.first("p.xs").alias("x"), F.first("p.ys").alias("y"), F.array_sort(F.collect_set("edge_id")).alias("edge_ids"))
    return at.where("size(edge_ids) > 1")


def label_positions(results: DataFrame) -> DataFrame:
    """(net, grid, solver, node_id, x, y, side): for each station the first of eight sides that no path leaves by; null if all are taken."""
    ends = results.select("net", "grid", "solver", F.inline("paths"))
    octant = lambda dx, dy: F.pmod(F.round(F.atan2(dy, dx) / 0.7853981633974483).cast("int"), F.lit(8))
    a = ends.select("net", "grid", "solver", F.col("gids")[0].alias("gid"), octant(F.col("xs")[1] - F.col("xs")[0], F.col("ys")[1] - F.col("ys")[0]).alias("o"))
    b = ends.select("net", "grid", "solver", F.element_at("gids", -1).alias("gid"), octant(F.element_at("xs", -2) - F.element_at("xs", -1), F.element_at("ys", -2) - F.element_at("ys", -1)).alias("o"))
    used = a.unionByName(b).groupBy("net", "grid", "solver", "gid").agg(F.collect_set("o").alias("used"))
    at = results.select("net", "grid", "solver", F.inline("image")).join(used, ["net", "grid", "solver", "gid"], "left")
    sides = F.array(*[F.lit(k) for k in (0, 4, 1, 7, 3, 5, 2, 6)])
    return at.select("net", "grid", "solver", "node_id", "x", "y", F.get(F.array_except(sides, F.coalesce("used", F.array().cast("array<int>"))), F.lit(0)).alias("side"))
