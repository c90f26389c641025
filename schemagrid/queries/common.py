"""Networks and grids that many queries start from, kept once for each session and folder."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from ..operators import grids, networks, prep
from ..plans.cut import cut, cut_all
from ..schema import LAYOUT_DEGREE, NETS


class Base:
    """Nodes, edges, stops and frames of some nets; small tables, cut from the facts they come from."""

    def __init__(self, spark: SparkSession, sf_dir: str, names: tuple[str, ...] = NETS, stops: bool = True, cap: str = "small"):
        self.spark, self.sf_dir = spark, sf_dir
        nodes, edges = networks.networks(spark, sf_dir, names) if cap == "small" else networks.networks(spark, sf_dir, names, cap=cap)
        self.nodes, self.edges = cut_all(nodes.coalesce(4), edges.coalesce(4))
        self.all_nodes, self.all_edges = networks.with_stops(self.nodes, self.edges) if stops else (self.nodes, self.edges)
        self.frames = cut(prep.frame(self.nodes, (networks.cell_size if stops else prep.cell_size)(self.nodes, self.edges)).coalesce(1))
        self.made: dict[str, tuple[DataFrame, DataFrame]] = {}
        self.parts: dict[str, tuple[DataFrame, DataFrame, DataFrame]] = {}

    def grid(self, kind: str) -> tuple[DataFrame, DataFrame]:
        if kind not in self.made:
            points, edges = grids.octilinear_grid(kind, self.nodes, self.frames)
            n = max(4, self.spark.sparkContext.defaultParallelism)  # the last step of a grid is made by as many tasks
            self.made[kind] = cut(points.coalesce(n)), cut(edges.coalesce(n))
        return self.made[kind]

    def split(self, layout: str) -> tuple[DataFrame, DataFrame, DataFrame]:
        """(nodes, edges, rotation) with nodes split to what the layout can draw."""
        if layout not in self.parts:
            limit = LAYOUT_DEGREE[layout]
            placed = cut(prep.chunks(self.nodes, self.edges, limit).coalesce(4))
            parts = placed, cut(prep.chains(self.nodes, self.edges, placed).coalesce(4))
            nodes, edges, _ = prep.split_nodes(self.nodes, self.edges, limit, parts=parts)
            self.parts[layout] = cut_all(nodes.coalesce(4), edges.coalesce(4), prep.split_rotation(self.nodes, self.edges, limit, parts).coalesce(4))
        return self.parts[layout]


@lru_cache(maxsize=64)
def _base(application: str, spark: SparkSession, sf_dir: str, names: tuple[str, ...], stops: bool, cap: str) -> Base:
    return Base(spark, sf_dir, names, stops, cap)


def base(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = NETS, stops: bool = True, cap: str = "small") -> Base:
    return _base(spark.sparkContext.applicationId, spark, sf_dir, names, stops, cap)
