"""Reading the given tables and edge lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import EDGES, NODES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def nodes_from_csv(spark: SparkSession, path: str) -> DataFrame:
    """Nodes from csv files with a header; the schema is fixed, nothing is inferred."""
    return spark.read.csv(path, header=True, schema=NODES)


def edges_from_json(spark: SparkSession, path: str) -> DataFrame:
    """Edges from json lines; line names are sorted and distinct, ends are ordered."""
    raw = spark.read.json(path, schema=EDGES)
    return raw.select(
        "net", "edge_id", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), F.array_sort(F.array_distinct("lines")).alias("lines")
    )


def edges_from_features(spark: SparkSession, path: str, net: str) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges) from one json feature a line: LineString geometry with integer positions, a ``lines`` property.

    Ends at equal positions are one node; its id is the hash of the position, so no global numbering is needed.
    """
    shape = "geometry struct<type:string, coordinates:array<array<bigint>>>, properties struct<lines:array<string>>"
    raw = spark.read.json(path, schema=shape).where("geometry.type = 'LineString' AND size(geometry.coordinates) >= 2")
    c = F.col("geometry.coordinates")
    ends = raw.select(c[0].alias("p"), F.element_at(c, -1).alias("q"), F.col("properties.lines").alias("lines"))

    def key(p):
        return F.xxhash64(p[0], p[1])

    edges = ends.select(F.least(key(F.col("p")), key(F.col("q"))).alias("u"), F.greatest(key(F.col("p")), key(F.col("q"))).alias("v"), "lines")
    edges = edges.where("u != v").groupBy("u", "v").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("lines")))).alias("lines"))
    edges = edges.select(F.lit(net).alias("net"), F.xxhash64("u", "v").alias("edge_id"), "u", "v", "lines")
    points = ends.select(F.explode(F.array("p", "q")).alias("p")).select(F.lit(net).alias("net"), key(F.col("p")).alias("node_id"), F.col("p")[0].alias("x"), F.col("p")[1].alias("y"))
    return points.distinct().withColumn("is_station", F.lit(True)), edges
