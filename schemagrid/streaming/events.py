"""Streams over the events: windows, sessions, and trajectories that keep networks up to date."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.cut import shared_folder

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The events as a file stream; the schema is fixed, and ts becomes a timestamp for watermarks."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("bigint")).alias("cents"))


def sliding(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def cells(events: DataFrame, hours: int = 4, width: int = 50) -> DataFrame:
    """(user_id, ts, event_id, cell): the cell of traj_net that an event falls in."""
    x, y = (F.hour("ts") / hours).cast("bigint"), F.floor(F.col("value") / width).cast("bigint")
    return events.select("user_id", "ts", "event_id", (x * 1000 + y).alias("cell"))


def trajectory_edges(events: DataFrame) -> DataFrame:
    """(user_id, u, v, n): steps between cells of each user; the state of a user is the last cell."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        last = state.get[0] if state.exists else None
        found: dict[tuple[int, int], int] = {}
        for cell in rows["cell"].tolist():
            if last is not None and cell != last:
                pair = (min(last, cell), max(last, cell))
                found[pair] = found.get(pair, 0) + 1
            last = cell
        state.update((last,))
        if found:
            yield pd.DataFrame([(key[0], u, v, n) for (u, v), n in sorted(found.items())], columns=["user_id", "u", "v", "n"])

    return cells(events).groupBy("user_id").applyInPandasWithState(step, "user_id bigint, u bigint, v bigint, n bigint", "last bigint", "append", GroupStateTimeout.NoTimeout)


def ran(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all that is there; each batch is written under the shared folder and read back.

    In complete mode the last batch holds everything; in append mode all batches do.
    """
    spark = stream.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/out/{number:09d}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").foreachBatch(put).trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.parquet(f"{folder}/out/*")
    if mode == "complete":
        last = out.agg(F.max("batch")).first()[0]
        out = out.where(F.col("batch") == last)
    return out.drop("batch")


def audited(spark: SparkSession, parts: list[DataFrame], late_seconds: int = 3600) -> DataFrame:
    """(batch, n, n_late) of parts that arrive one after the other, each as one batch of one stream.

    A row is late if its ts lies more than ``late_seconds`` behind the greatest ts of all batches before its own; such rows are
    what a watermark of that delay may refuse. Rows without ts are never late. The greatest ts of a batch is kept under
    the shared folder by batch number, so a batch that is run again after a failure gives the same rows.
    """
    folder = f"{shared_folder(spark)}/audit-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        before = None
        if number:  # one row for each batch before
            seen = spark.read.parquet(*[f"{folder}/out/{b:09d}" for b in range(number)])
            before = seen.agg(F.max("latest").alias("m")).first().m
        at = F.unix_micros(F.col("ts").cast("timestamp"))
        is_late = F.lit(False) if before is None else at < before - late_seconds * 1_000_000
        batch.agg(F.count("*").alias("n"), F.count_if(is_late).alias("n_late"), F.max(at).alias("latest")).withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/out/{number:09d}")

    for k, part in enumerate(parts):
        part.write.parquet(f"{folder}/in/{k:09d}")
        stream = spark.readStream.schema(part.schema).parquet(f"{folder}/in/*")
        stream.writeStream.option("checkpointLocation", f"{folder}/state").foreachBatch(put).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{folder}/out/*").select("batch", "n", "n_late")


def dirty_nets(edge_batch: DataFrame, known: DataFrame) -> DataFrame:
    """Edges whose counts change by a batch; only maps of their nets have to be routed again."""
    new = edge_batch.groupBy("net", "u", "v").agg(F.sum("n").alias("n_new"))
    return new.join(known, ["net", "u", "v"], "left").select("net", "u", "v", (F.col("n_new") + F.coalesce("n", F.lit(0))).alias("n"), F.col("n").isNull().alias("is_new"))
