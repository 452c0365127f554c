"""The folder that all executors see."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def top_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Only a local master, whose executors are this process, may do without."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that all executors see")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="planrank-"))
    return sc.getCheckpointDir()


def folder(spark: SparkSession, name: str) -> str:
    """A new folder in it."""
    return f"{top_folder(spark)}/{name}-{uuid.uuid4().hex}"


def kept(df: DataFrame) -> DataFrame:
    """The rows without their lineage, by a checkpoint, so that a lost executor costs no recomputation."""
    top_folder(df.sparkSession)
    return df.checkpoint(eager=True)
