"""SQL functions of the map engine; all are expressions, none runs Python."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "sg_octile(dx DOUBLE, dy DOUBLE)": ("DOUBLE", "greatest(abs(dx), abs(dy))"),
    "sg_snap(v BIGINT, lo BIGINT, d BIGINT)": ("BIGINT", "(2 * (v - lo) + d) div (2 * d)"),
    "sg_ring_slots(r INT, b INT)": ("INT", "CAST(b * shiftleft(1, length(bin(r)) - 1) AS INT)"),
    "sg_bend(n INT, p INT, q INT)": ("INT", "n div 2 - least(abs(p - q), n - abs(p - q))"),
    "sg_preserved_weight(n INT, w DOUBLE, c180 DOUBLE)": ("DOUBLE", "(n - 1) * c180 + n * w"),
    "sg_wkt(poly ARRAY<STRUCT<x: DOUBLE, y: DOUBLE>>)": ("STRING", "concat('LINESTRING (', array_join(transform(poly, p -> concat_ws(' ', CAST(p.x AS STRING), CAST(p.y AS STRING))), ', '), ')')"),
}


def register(spark: SparkSession) -> None:
    for head, (kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
