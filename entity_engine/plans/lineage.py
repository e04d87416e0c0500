"""Cutting the lineage of iterative plans so that a lost executor costs one step."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The folder that the session names as shared; on one machine (tests) a folder of our own where none is named."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = context.getConf().get("spark.checkpoint.dir")
        if not named and not context.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame, group_mb: int = 128) -> DataFrame:
    """The same cut for many rows: Parquet in the shared folder, where a checkpoint would hold every row at its full length.

    group_mb: what a task holds of a file while it writes or reads it.
    """
    path = f"{folder(df.sparkSession)}/rows-{uuid.uuid4().hex}"
    df.write.option("parquet.block.size", group_mb << 20).parquet(path)
    return df.sparkSession.read.parquet(path)
