"""Writing grids, images and drawings."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_grid(df: DataFrame, path: str) -> None:
    """Parquet by net, so that a reader of one net prunes to its folder."""
    df.write.partitionBy("net").mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int = 32, columns: tuple[str, ...] = ("net", "gid")) -> None:
    """A table bucketed by its join key: later joins on it need no shuffle."""
    df.write.bucketBy(buckets, *columns).sortBy(*columns).mode("overwrite").saveAsTable(name)


def write_drawing(wkt: DataFrame, path: str) -> None:
    wkt.selectExpr("net", "grid", "solver", "concat_ws('\\t', edge_id, array_join(lines, ','), wkt) AS value").write.partitionBy("net", "grid", "solver").mode("overwrite").text(path)


def write_svg(svg: DataFrame, path: str) -> None:
    svg.selectExpr("net", "grid", "solver", "svg AS value").write.partitionBy("net", "grid", "solver").mode("overwrite").text(path)
