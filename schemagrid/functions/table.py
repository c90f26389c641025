"""Table functions and an aggregate for SQL users; the engine's own plans do not need them."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.grids import monotone_chain


@udtf(returnType="ring int, slot int")
class RingNodes:
    """sg_ring_nodes(rings, b): slots of a pseudo-orthoradial grid."""

    def eval(self, rings: int, b: int):
        for r in range(1, rings + 1):
            for j in range(b << (r.bit_length() - 1)):
                yield r, j


@udtf(returnType="gx int, gy int")
class HananPoints:
    """sg_hanan_points(xs, ys, cols, rows): octilinear Hanan points of a few lattice points."""

    def eval(self, xs: list, ys: list, cols: int, rows: int):
        lines = {("x", x) for x in xs} | {("y", y) for y in ys} | {("d", x - y) for x, y in zip(xs, ys)} | {("a", x + y) for x, y in zip(xs, ys)}
        for x in range(cols + 1):
            for y in range(rows + 1):
                if sum(k in lines for k in (("x", x), ("y", y), ("d", x - y), ("a", x + y))) > 1:
                    yield x, y


@udtf(returnType="gx int, gy int")
class GridLines:
    """sg_grid_points(cols, rows): all points of a lattice."""

    def eval(self, cols: int, rows: int):
        for x in range(cols + 1):
            for y in range(rows + 1):
                yield x, y


def hull_size(xs: pd.Series, ys: pd.Series) -> float:
    """Twice the area of the convex hull of a group's integer points."""
    h = monotone_chain(list(zip(xs.astype(int).tolist(), ys.astype(int).tolist())))
    return float(abs(sum(a[0] * b[1] - a[1] * b[0] for a, b in zip(h, h[1:] + h[:1]))))


def hull_aggregate():
    @pandas_udf("double")
    def convex_hull_area2(xs: pd.Series, ys: pd.Series) -> float:
        return hull_size(xs, ys)

    return convex_hull_area2


def register(spark: SparkSession) -> None:
    spark.udtf.register("sg_ring_nodes", RingNodes)
    spark.udtf.register("sg_hanan_points", HananPoints)
    spark.udtf.register("sg_grid_points", GridLines)
    spark.udf.register("sg_hull_area2", hull_aggregate())
