"""Experiments over networks, grids, layouts and solvers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import grids, prep
from ..operators.networks import STOPS, micro, union
from ..schema import LAYOUT_DEGREE
from . import problem
from .cut import cut


def stops(edges: DataFrame) -> DataFrame:
    """(net, edge_id, c): the contracted nodes of each edge of the derived networks, to be taken before nodes are split."""
    return edges.select("net", "edge_id", F.expr(STOPS).alias("c"))


def octilinear_problems(base, kinds=grids.GRIDS, density: bool = True) -> DataFrame:
    nodes, edges, around = base.split("octi")
    c = stops(base.edges) if density else None
    return union([problem.packed(nodes, edges, base.frames, *base.grid(k), k, around=around, contracted=c) for k in kinds])


def orthoradial(base, doubling: bool = True) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(frames with the centre in cells, points, edges) of the orthoradial grids."""
    frame = grids.orthoradial_frame(base.nodes, base.edges, base.frames)
    origin = base.frames.select("net", "x0", "y0")
    placed = frame.join(origin, "net").select("net", "d", "x0", "y0", "rings", ((F.col("cx") - F.col("x0")) / F.col("d")).alias("ox"), ((F.col("cy") - F.col("y0")) / F.col("d")).alias("oy"), F.lit(8).alias("b"), F.lit(doubling).alias("doubling"))
    return placed, grids.orthoradial_nodes(frame, 8, doubling), grids.orthoradial_edges(frame, 8, doubling)


def layout_problems(base, layout: str) -> DataFrame:
    """Problems on the triangular, the pseudo-orthoradial (``ortho``) or the orthoradial grid (``fixed``), with nodes split to the layout's degree."""
    shape = "ortho" if layout == "fixed" else layout
    nodes, edges, around = base.split(shape)
    if layout == "hexa":
        points = grids.triangular_nodes(base.frames)
        return problem.packed(nodes, edges, base.frames, points, grids.triangular_edges(points), "triangular", "hexa", around, stops(base.edges))
    placed, points, rings = orthoradial(base, layout == "ortho")
    return problem.packed(nodes, edges, placed, points, rings, "pseudo_ortho" if layout == "ortho" else "orthoradial", "ortho", around, stops(base.edges))


def maps(base, layout: str) -> DataFrame:
    """(net, nodes, edges, around, layout, frame, sites): one small row for each net, from which ``problem.dealt_maps`` makes the same problems on any grid."""
    shape = "ortho" if layout == "fixed" else layout
    nodes, edges, around = base.split(shape)
    frames = orthoradial(base, layout == "ortho")[0].drop("b", "doubling") if shape == "ortho" else base.frames
    sites = base.nodes.groupBy("net").agg(F.collect_list(F.struct("x", "y")).alias("sites"))
    frame = frames.select("net", F.struct(*[c for c in frames.columns if c != "net"]).alias("frame"))
    return problem.nets(nodes, edges, frames, around, stops(base.edges)).join(frame, "net").join(sites, "net").withColumn("layout", F.lit(shape))


class Tiny:
    """The first m edges of each net on lattices of a few cells, for the exact search; used like ``queries.common.Base``."""

    def __init__(self, base, m: int = 4, cells: int = 5):
        nodes, edges = micro(base.nodes, base.edges, m)
        self.nodes, self.edges = cut(nodes), cut(edges)
        extent = self.nodes.groupBy("net").agg(F.greatest(F.max("x") - F.min("x"), F.max("y") - F.min("y"), F.lit(1)).alias("w"))
        d = extent.select("net", F.expr(f"cast((w + {cells - 2} - 1) div {cells - 2} AS bigint)").alias("d"))
        self.frames = cut(prep.frame(self.nodes, d))

    def grid(self, kind: str) -> tuple[DataFrame, DataFrame]:
        return grids.octilinear_grid(kind, self.nodes, self.frames)

    def split(self, layout: str) -> tuple[DataFrame, DataFrame, DataFrame]:
        limit = LAYOUT_DEGREE[layout]
        nodes, edges, _ = prep.split_nodes(self.nodes, self.edges, limit)
        return cut(nodes), cut(edges), cut(prep.split_rotation(self.nodes, self.edges, limit))


def micro_problems(base, m: int = 4, cells: int = 5, kinds=grids.GRIDS) -> DataFrame:
    """Problems of the first m edges of each net on lattices of a few cells, without stops."""
    return octilinear_problems(Tiny(base, m, cells), kinds, density=False)


def micro_layouts(base, m: int = 4, cells: int = 4) -> DataFrame:
    """The same on triangular and pseudo-orthoradial grids."""
    tiny = Tiny(base, m, cells)
    return union([layout_problems(tiny, lay) for lay in ("hexa", "ortho")])


def against(results: DataFrame, column: str, reference: str = "full", every: bool = False) -> DataFrame:
    """Results with delta = value / value of the same net and solver on the reference grid - 1.

    Costs of violated images have none; times (``every``) count for all images.
    """
    ok = F.col(column) if every else F.when(F.col("viol") == 0, F.col(column))
    ref = results.where(F.col("grid") == reference).select("net", "solver", ok.alias("ref"))
    return results.join(ref, ["net", "solver"], "left").withColumn("delta", ok / F.col("ref") - 1)


def wide(results: DataFrame, columns: tuple[str, ...], kinds=grids.GRIDS) -> DataFrame:
    """One row for each net and solver, one group of columns for each grid."""
    return results.groupBy("net", "solver").pivot("grid", list(kinds)).agg(*[F.first(c).alias(c) for c in columns])


def reduction(sizes: DataFrame, columns: tuple[str, ...], kinds=grids.GRIDS) -> DataFrame:
    """(grid, mean reduction of each column against the full grid)."""
    full = sizes.where("grid = 'full'").select("net", *[F.col(c).alias(f"full_{c}") for c in columns])
    return sizes.join(full, "net").groupBy("grid").agg(*[F.round(F.avg(1 - F.col(c) / F.col(f"full_{c}")), 4).alias(f"red_{c}") for c in columns])
