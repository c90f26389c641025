"""Base grids as DataFrames: lattice points of each net's frame and the edges between them.

Only points that a grid keeps are ever made: the hull by intervals of rows, the quadtree by counts
of cells, the Hanan grids by lines. ``frames`` has one row for each net (net, d, x0, y0, cols,
rows). All coordinates are integers, so every grid is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.cut import cut
from ..schema import HEXA, OCTI
from .prep import degrees, snap

HALF = (0, 1, 2, 3)  # the four directions that make each octilinear edge once


def directions(table=OCTI, some=HALF):
    return F.array(*[F.struct(F.lit(k).alias("dir"), F.lit(table[k][0]).alias("dx"), F.lit(table[k][1]).alias("dy")) for k in some])


# --- full lattice -------------------------------------------------------------------------------


def full_nodes(frames: DataFrame) -> DataFrame:
    return frames.select("net", "rows", F.explode(F.expr("sequence(0, cast(cols AS int))")).alias("gx")).select("net", "gx", F.explode(F.expr("sequence(0, cast(rows AS int))")).alias("gy"))


def full_edges(frames: DataFrame) -> DataFrame:
    """Edges of the whole lattice by arithmetic, without a join."""
    at = frames.select("net", "cols", "rows", F.explode(F.expr("sequence(0, cast(cols AS int))")).alias("ax")).select("net", "cols", "rows", "ax", F.explode(F.expr("sequence(0, cast(rows AS int))")).alias("ay"))
    e = at.select("*", F.inline(directions())).withColumns({"bx": F.col("ax") + F.col("dx"), "by": F.col("ay") + F.col("dy")})
    return e.where("bx BETWEEN 0 AND cols AND by BETWEEN 0 AND rows").select("net", "ax", "ay", "bx", "by", "dir", F.lit(1).alias("span"))


def unit_edges(nodes: DataFrame) -> DataFrame:
    """Edges of unit steps between the given points."""
    e = nodes.select("net", F.col("gx").alias("ax"), F.col("gy").alias("ay"), F.inline(directions())).select("net", "ax", "ay", (F.col("ax") + F.col("dx")).alias("bx"), (F.col("ay") + F.col("dy")).alias("by"), "dir", F.lit(1).alias("span"))
    return e.join(nodes.select("net", F.col("gx").alias("bx"), F.col("gy").alias("by")), ["net", "bx", "by"], "left_semi").select("net", "ax", "ay", "bx", "by", "dir", "span")


# --- convex hull --------------------------------------------------------------------------------


def monotone_chain(points: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Corners of the convex hull against the clock, without points in the middle of a side."""
    points = sorted(set(points))
    if len(points) < 3:
        return points

    def half(ordered: list[tuple[int, int]]) -> list[tuple[int, int]]:
        out: list[tuple[int, int]] = []
        for p in ordered:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out[:-1]

    return half(points) + half(points[::-1])


def convex_hull(points: DataFrame) -> DataFrame:
    """(net, k, x, y): hull corners of each net's points, against the clock.

    Partial hulls are made in each partition, so that only their corners are shuffled.
    """

    def hulls(rows: Iterator[tuple[str, list[tuple[int, int]]]]) -> pd.DataFrame:
        made = [(net, k, x, y) for net, points in rows for k, (x, y) in enumerate(monotone_chain(points))]
        return pd.DataFrame(made, columns=["net", "k", "x", "y"])

    def partial(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[str, list[tuple[int, int]]] = {}
        for f in frames:
            for net, part in f.groupby("net"):
                held[net] = monotone_chain(held.get(net, []) + list(zip(part["x"].tolist(), part["y"].tolist())))
        yield hulls(held.items())

    def final(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        return hulls([(key[0], list(zip(f["x"].tolist(), f["y"].tolist())))])

    kind = "net string, k int, x bigint, y bigint"
    return points.select("net", "x", "y").mapInPandas(partial, kind).groupBy("net").applyInPandas(final, kind)


def in_hull(points: DataFrame, hull: DataFrame) -> DataFrame:
    """Points (net, x, y) on or within the hull (net, k, x, y) of their net: left of no side's right hand."""
    w = Window.partitionBy("net").orderBy("k")
    sides = hull.select("net", F.col("x").alias("x1"), F.col("y").alias("y1"), F.coalesce(F.lead("x").over(w), F.first("x").over(w)).alias("x2"), F.coalesce(F.lead("y").over(w), F.first("y").over(w)).alias("y2"))
    out = points.alias("p").join(sides.alias("s"), F.expr("p.net = s.net AND (x2 - x1) * (p.y - y1) - (y2 - y1) * (p.x - x1) < 0"), "left_anti")
    return out.join(hull.select("net").distinct(), "net", "left_semi")


def padded_points(nodes: DataFrame, frames: DataFrame, pad_cells: int = 1) -> DataFrame:
    """Each node moved by the padding to its four sides."""
    r = F.col("d") * pad_cells
    at = nodes.join(frames.select("net", "d"), "net")
    return at.select("net", F.explode(F.array(*[F.struct((F.col("x") + a * r).alias("x"), (F.col("y") + b * r).alias("y")) for a, b in ((1, 0), (-1, 0), (0, 1), (0, -1))])).alias("p")).select("net", "p.x", "p.y")


def hull_nodes(nodes: DataFrame, frames: DataFrame, pad_cells: int = 1) -> DataFrame:
    """Lattice points inside the padded hull: each row is cut to its interval, outside points are never made."""
    hull = convex_hull(padded_points(nodes, frames, pad_cells))
    w = Window.partitionBy("net").orderBy("k")
    again = Window.partitionBy("net")
    sides = hull.select("net", "x", "y", F.coalesce(F.lead("x").over(w), F.first("x").over(w)).alias("x2"), F.coalesce(F.lead("y").over(w), F.first("y").over(w)).alias("y2"), F.count("*").over(again).alias("n"))
    at = sides.join(frames, "net").withColumn("gy", F.explode(F.expr("sequence(0, cast(rows AS int))"))).withColumn("py", F.expr("y0 + gy * d")).where("py BETWEEN least(y, y2) AND greatest(y, y2)")
    # where the side meets the row: x + (x2 - x) * (py - y) / (y2 - y); flat sides count with both ends
    dy = "(CASE WHEN y2 = y THEN 1 ELSE abs(y2 - y) END)"
    over = f"((x - x0) * {dy} + (CASE WHEN y2 = y THEN 0 ELSE (x2 - x) * (py - y) * sign(y2 - y) END))"
    over = f"cast({over} AS bigint)"
    up = f"-(CASE WHEN -({over}) >= 0 THEN (-({over})) div ({dy} * d) ELSE -((({over}) + {dy} * d - 1) div ({dy} * d)) END)"
    down = f"(CASE WHEN {over} >= 0 THEN ({over}) div ({dy} * d) ELSE -((-({over}) + {dy} * d - 1) div ({dy} * d)) END)"
    span = at.groupBy("net", "gy", "cols").agg(F.min(F.expr(up)).alias("lo"), F.max(F.expr(down)).alias("hi"))
    return span.where("greatest(lo, 0) <= least(hi, cols)").select("net", F.explode(F.expr("sequence(cast(greatest(lo, 0) AS int), cast(least(hi, cols) AS int))")).alias("gx"), "gy")


# --- quadtree -----------------------------------------------------------------------------------


def quadtree_cells(nodes: DataFrame, frames: DataFrame, t: int = 1, min_cell: int = 1) -> DataFrame:
    """(net, side, cx, cy, n, leaf): all cells of each net's tree, sides in lattice units.

    A cell is split if it holds more than t points and its halves are not below ``min_cell``.
    Counts never grow downwards, so a cell exists iff its parent is split: counts of all levels
    come from one aggregation, without recursion.
    """
    box = frames.withColumn("top", F.expr("cast(ceil(log2(greatest(cols, rows, 1)) - 1e-9) AS int)"))
    p = nodes.join(box, "net").withColumn("level", F.explode(F.expr("sequence(0, top)")))
    side = F.expr("shiftleft(cast(1 AS bigint), level)")
    counts = p.select("net", "top", side.alias("side"), F.expr("(x - x0) div (d * shiftleft(cast(1 AS bigint), level))").alias("cx"), F.expr("(y - y0) div (d * shiftleft(cast(1 AS bigint), level))").alias("cy")).groupBy("net", "side", "cx", "cy").agg(F.count("*").alias("n"))
    split = counts.where((F.col("n") > t) & (F.col("side") >= 2 * min_cell))
    quarters = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (0, 1) for b in (0, 1)])
    children = split.select("net", F.expr("side div 2").alias("side"), F.col("cx"), F.col("cy"), F.inline(quarters)).select("net", "side", F.expr("2 * cx + a").alias("cx"), F.expr("2 * cy + b").alias("cy"))
    root = box.select("net", F.expr("shiftleft(cast(1 AS bigint), top)").alias("side"), F.lit(0).cast("bigint").alias("cx"), F.lit(0).cast("bigint").alias("cy"))
    cells = root.unionByName(children).join(counts, ["net", "side", "cx", "cy"], "left")
    return cells.select("net", "side", "cx", "cy", F.coalesce("n", F.lit(0)).alias("n"), (~((F.coalesce("n", F.lit(0)) > t) & (F.col("side") >= 2 * min_cell))).alias("leaf"))


def quadtree_grid(nodes: DataFrame, frames: DataFrame, t: int = 1, min_cell: int = 1) -> tuple[DataFrame, DataFrame]:
    """(points, edges): corners of leaves; sides of leaves, cut at the corners of smaller neighbours; both diagonals of each leaf."""
    leaf = quadtree_cells(nodes, frames, t, min_cell).where("leaf").select("net", F.col("side").cast("int").alias("s"), F.expr("cast(cx * side AS int)").alias("x"), F.expr("cast(cy * side AS int)").alias("y"))
    corner = F.array(*[F.struct(F.expr(f"x + {a} * s").alias("gx"), F.expr(f"y + {b} * s").alias("gy")) for a in (0, 1) for b in (0, 1)])
    points = leaf.select("net", F.inline(corner)).distinct()
    sides = leaf.select("net", F.explode(F.array(*[F.struct(F.lit(d).alias("dir"), F.expr(c).alias("line"), F.expr(f).alias("a"), F.expr(f"{f} + s").alias("b")) for d, c, f in ((0, "y", "x"), (0, "y + s", "x"), (2, "x", "y"), (2, "x + s", "y"))])).alias("l")).select("net", "l.*").distinct()
    on = points.select("net", F.explode(F.array(F.struct(F.lit(0).alias("dir"), F.col("gy").alias("line"), F.col("gx").alias("at")), F.struct(F.lit(2).alias("dir"), F.col("gx").alias("line"), F.col("gy").alias("at")))).alias("p")).select("net", "p.*")
    cut_at = sides.join(on, ["net", "dir", "line"]).where("at BETWEEN a AND b")
    w = Window.partitionBy("net", "dir", "line", "a", "b").orderBy("at")
    parts = cut_at.withColumn("to", F.lead("at").over(w)).where("to IS NOT NULL").select("net", "dir", "line", "at", "to").distinct()
    straight = parts.select("net", F.expr("if(dir = 0, at, line)").alias("ax"), F.expr("if(dir = 0, line, at)").alias("ay"), F.expr("if(dir = 0, to, line)").alias("bx"), F.expr("if(dir = 0, line, to)").alias("by"), "dir", F.expr("to - at").alias("span"))
    diagonal = leaf.select("net", F.inline(F.array(F.struct(F.col("x").alias("ax"), F.col("y").alias("ay"), F.expr("x + s").alias("bx"), F.expr("y + s").alias("by"), F.lit(1).alias("dir"), F.col("s").alias("span")), F.struct(F.expr("x + s").alias("ax"), F.col("y").alias("ay"), F.col("x").alias("bx"), F.expr("y + s").alias("by"), F.lit(3).alias("dir"), F.col("s").alias("span")))))
    return points, straight.unionByName(diagonal)


def cropped(points: DataFrame, edges: DataFrame, frames: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Points within the frame and the edges between them."""
    f = frames.select("net", "cols", "rows")
    inside = points.join(f, "net").where("gx BETWEEN 0 AND cols AND gy BETWEEN 0 AND rows").select("net", "gx", "gy")
    kept = edges.join(f, "net").where("least(ax, bx) >= 0 AND greatest(ax, bx) <= cols AND least(ay, by) >= 0 AND greatest(ay, by) <= rows").select(*edges.columns)
    return inside, kept


# --- Hanan grids --------------------------------------------------------------------------------

#: The line families: constant as an expression of a point, and the position along the line.
FAMILIES = {0: ("gy", "gx"), 1: ("gx - gy", "gx"), 2: ("gx", "gy"), 3: ("gx + gy", "gx")}


def hanan_lines(points: DataFrame, families=(0, 1, 2, 3)) -> DataFrame:
    """(net, dir, c): distinct lines through the points."""
    return points.select("net", F.inline(F.array(*[F.struct(F.lit(k).alias("dir"), F.expr(FAMILIES[k][0]).cast("int").alias("c")) for k in families]))).distinct()


def hanan_points(lines: DataFrame, frames: DataFrame) -> DataFrame:
    """Lattice points of the frame where two lines of different families meet."""
    meet = {(0, 1): ("p + q", "p"), (0, 2): ("q", "p"), (0, 3): ("q - p", "p"), (1, 2): ("q", "q - p"), (1, 3): ("(p + q) div 2", "(q - p) div 2"), (2, 3): ("p", "q - p")}
    f, out = frames.select("net", "cols", "rows"), None
    for (a, b), (x, y) in meet.items():
        m = lines.where(F.col("dir") == a).select("net", F.col("c").alias("p")).join(lines.where(F.col("dir") == b).select("net", F.col("c").alias("q")), "net")
        if (a, b) == (1, 3):
            m = m.where("(p + q) % 2 = 0")
        m = m.select("net", F.expr(x).cast("int").alias("gx"), F.expr(y).cast("int").alias("gy"))
        out = m if out is None else out.unionByName(m)
    return out.join(F.broadcast(f), "net").where("gx BETWEEN 0 AND cols AND gy BETWEEN 0 AND rows").select("net", "gx", "gy").distinct()


def edges_on_lines(points: DataFrame, lines: DataFrame) -> DataFrame:
    """Edges between neighbours on the same drawn line; one window over the points of each line."""
    on = points.select("net", "gx", "gy", F.inline(F.array(*[F.struct(F.lit(k).alias("dir"), F.expr(c).cast("int").alias("c"), F.expr(p).cast("int").alias("at")) for k, (c, p) in FAMILIES.items()])))
    on = on.join(lines, ["net", "dir", "c"], "left_semi")
    w = Window.partitionBy("net", "dir", "c").orderBy("at")
    e = on.withColumns({"bx": F.lead("gx").over(w), "by": F.lead("gy").over(w), "to": F.lead("at").over(w)}).where("to IS NOT NULL")
    # family 3 falls to the right; its edges are listed from the right end, whose direction is 3
    turn = F.col("dir") == 3
    a = [F.when(turn, F.col(q)).otherwise(F.col(p)) for p, q in (("gx", "bx"), ("gy", "by"))]
    b = [F.when(turn, F.col(p)).otherwise(F.col(q)) for p, q in (("gx", "bx"), ("gy", "by"))]
    return e.select("net", a[0].alias("ax"), a[1].alias("ay"), b[0].alias("bx"), b[1].alias("by"), "dir", F.expr("to - at").alias("span"))


def hanan_grid(points: DataFrame, frames: DataFrame, iterations: int | str = 1, families=(0, 1, 2, 3)) -> tuple[DataFrame, DataFrame]:
    """(points, edges) of the octilinear Hanan grid; each further iteration feeds the points back.

    ``iterations='until_full'`` goes on until no point is added. Iterations are cut from their lineage.
    """
    seeds, before, k = points.select("net", "gx", "gy").distinct(), -1, 0
    while True:
        lines = hanan_lines(seeds, families)
        got = hanan_points(lines, frames)
        k += 1
        if iterations != "until_full" and k >= iterations:
            break
        got = seeds = cut(got)
        if iterations == "until_full":
            n = got.count()
            if n == before:
                break
            before = n
    return got, edges_on_lines(got, lines)


def rectilinear_hanan(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The classic grid: horizontal and vertical lines through the points."""
    lines = hanan_lines(points, (0, 2))
    h, v = (lines.where(F.col("dir") == k) for k in (0, 2))
    at = v.select("net", F.col("c").alias("gx")).join(h.select("net", F.col("c").alias("gy")), "net")
    return at, edges_on_lines(at, lines)


# --- triangular and orthoradial -------------------------------------------------------------------


def triangular_nodes(frames: DataFrame) -> DataFrame:
    """(net, gx, gy) in axial steps: x = d (gx + gy / 2), y = d gy sqrt(3) / 2, covering the frame; integers only."""
    r = F.explode(F.expr("sequence(0, cast(ceil(sqrt(4.0D * rows * rows / 3)) AS int))"))
    at = frames.select("net", "cols", r.alias("gy"))
    return at.select("net", F.explode(F.expr("sequence(cast(-(gy div 2) AS int), cast((2 * cols - gy + 2 * gy) div 2 - gy AS int))")).alias("gx"), "gy")


def triangular_edges(points: DataFrame) -> DataFrame:
    e = points.select("net", F.col("gx").alias("ax"), F.col("gy").alias("ay"), F.inline(directions(HEXA, (0, 1, 2)))).select("net", "ax", "ay", (F.col("ax") + F.col("dx")).alias("bx"), (F.col("ay") + F.col("dy")).alias("by"), "dir", F.lit(1).alias("span"))
    return e.join(points.select("net", F.col("gx").alias("bx"), F.col("gy").alias("by")), ["net", "bx", "by"], "left_semi").select("net", "ax", "ay", "bx", "by", "dir", "span")


def orthoradial_frame(nodes: DataFrame, edges: DataFrame, frames: DataFrame, inner_radius: str = "d") -> DataFrame:
    """(net, d, cx, cy, rings): centred on the node of the highest degree (the least id of several), covering the frame.

    With ``inner_radius='d'`` ring segments are at least pi/4 of a cell long. With ``'4d/pi'`` rings lie 4/pi
    cells apart, which makes every segment at least one cell long; d is then that distance, rounded up.
    """
    w = Window.partitionBy("net").orderBy(F.desc("deg"), "node_id")
    centre = degrees(edges).withColumn("k", F.row_number().over(w)).where("k = 1").select("net", "node_id")
    if inner_radius not in ("d", "4d/pi"):
        raise ValueError(inner_radius)
    at = nodes.join(centre, ["net", "node_id"]).select("net", F.col("x").alias("cx"), F.col("y").alias("cy")).join(frames, "net")
    wide = F.ceil(F.col("d") * 4 / F.pi()).cast("bigint") if inner_radius == "4d/pi" else F.col("d")
    at = at.withColumn("ring", wide)
    far = "greatest(cx - x0, x0 + cols * d - cx) * greatest(cx - x0, x0 + cols * d - cx) + greatest(cy - y0, y0 + rows * d - cy) * greatest(cy - y0, y0 + rows * d - cy)"
    return at.select("net", F.col("ring").alias("d"), "cx", "cy", F.expr(f"cast(ceil(sqrt(cast({far} AS double)) / ring) AS int)").alias("rings"))


def slots(b: int, doubling: bool, ring: str = "gx") -> str:
    """Number of slots of a ring; with doubling it doubles whenever the radius does."""
    return f"cast({b} * shiftleft(1, length(bin({ring})) - 1) AS int)" if doubling else str(b)


def orthoradial_nodes(frames: DataFrame, b: int = 8, doubling: bool = True, center_node: bool = True) -> DataFrame:
    """(net, gx = ring, gy = slot); the centre is ring 0, slot 0."""
    at = frames.select("net", F.explode(F.expr("sequence(1, rings)")).alias("gx"))
    out = at.select("net", "gx", F.explode(F.expr(f"sequence(0, {slots(b, doubling)} - 1)")).alias("gy"))
    return out.unionByName(frames.select("net", F.lit(0).alias("gx"), F.lit(0).alias("gy"))) if center_node else out


def orthoradial_edges(frames: DataFrame, b: int = 8, doubling: bool = True, center_node: bool = True) -> DataFrame:
    """Edges by arithmetic on (ring, slot): dir 0 outwards, 1 along the ring; w respects the length of ring segments."""
    at = frames.select("net", "rings", F.explode(F.expr("sequence(1, rings)")).alias("ax")).select("net", "rings", "ax", F.expr(slots(b, doubling, "ax")).alias("n"), F.expr(slots(b, doubling, "ax + 1")).alias("n_out"))
    at = at.select("*", F.explode(F.expr("sequence(0, n - 1)")).alias("ay"))
    w = f"cast(ax AS double) * {b} / n"
    ring = at.select("net", "ax", "ay", F.col("ax").alias("bx"), F.expr("(ay + 1) % n").alias("by"), F.lit(1).alias("dir"), F.lit(1).alias("span"), F.round(F.expr(w), 6).alias("w"))
    out = at.where("ax < rings").select("net", "ax", "ay", F.expr("ax + 1").alias("bx"), F.expr("ay * (n_out div n)").alias("by"), F.lit(0).alias("dir"), F.lit(1).alias("span"), F.lit(1.0).alias("w"))
    edges = ring.unionByName(out)
    if center_node:
        spokes = frames.select("net", F.lit(0).alias("ax"), F.lit(0).alias("ay"), F.lit(1).alias("bx"), F.explode(F.expr(f"transform(sequence(0, 3), k -> k * {b} div 4)")).alias("by"), F.lit(0).alias("dir"), F.lit(1).alias("span"), F.lit(1.0).alias("w"))
        edges = edges.unionByName(spokes.select(*edges.columns))
    return edges


# --- shared -------------------------------------------------------------------------------------


def crossing_pairs(edges: DataFrame) -> DataFrame:
    """Pairs of octilinear grid edges that cross without a common point of the grid.

    Every edge is cut into half-steps' midpoints and lattice points inside it; two edges cross iff they share
    one of these places: doubled coordinates of the inner points. An equi-join on that place finds them.
    """
    step = F.create_map(*[x for k in HALF for x in (F.lit(k), F.array(F.lit(OCTI[k][0]), F.lit(OCTI[k][1])))])
    e = edges.select("net", "ax", "ay", "bx", "by", "dir", step[F.col("dir")].alias("s"), F.explode(F.expr("sequence(1, 2 * span - 1)")).alias("k"))
    places = e.select("net", "ax", "ay", "bx", "by", "dir", F.expr("2 * ax + k * s[0]").alias("hx"), F.expr("2 * ay + k * s[1]").alias("hy"))
    a = places.select("net", "hx", "hy", *[F.col(c).alias(f"{c}1") for c in ("ax", "ay", "bx", "by", "dir")])
    b = places.select("net", "hx", "hy", *[F.col(c).alias(f"{c}2") for c in ("ax", "ay", "bx", "by", "dir")])
    return a.join(b, ["net", "hx", "hy"]).where("dir1 < dir2").select("net", "ax1", "ay1", "bx1", "by1", "ax2", "ay2", "bx2", "by2")


GRIDS = ("full", "hull", "quadtree", "ohg1", "ohg2")


def octilinear_grid(kind: str, nodes: DataFrame, frames: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(points, edges) of one of the octilinear grids for each net."""
    if kind == "full":
        return full_nodes(frames), full_edges(frames)
    if kind == "hull":
        points = hull_nodes(nodes, frames)
        return points, unit_edges(points)
    if kind == "quadtree":
        return quadtree_grid(nodes, frames)
    if kind.startswith("ohg"):
        return hanan_grid(snap(nodes, frames), frames, int(kind[3:]))
    raise ValueError(kind)
