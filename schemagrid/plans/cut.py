"""Cutting long lineages of iterations through the shared checkpoint folder."""

from __future__ import annotations

import tempfile
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir. Where none is set, a temporary folder in local mode; on a cluster, whose executors would not share it, an error."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="spark-checkpoints-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def cut_all(*frames: DataFrame) -> tuple[DataFrame, ...]:
    """The same for several tables at once: their jobs run side by side, as each is too small to keep all cores busy."""
    shared_folder(frames[0].sparkSession)
    with ThreadPoolExecutor(len(frames)) as pool:
        return tuple(pool.map(cut, frames))
