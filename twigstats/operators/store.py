"""Frames computed once into the shared checkpoint folder."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def ensure_folder(spark: SparkSession) -> None:
    """The folder that the cluster names in spark.checkpoint.dir. Only a local session without one, as in tests, gets a temporary folder."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is not None:
        return
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None and not sc.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="twigstats-"))


def saved(df: DataFrame) -> DataFrame:
    """df, computed once: its plan is cut, and a lost executor costs no recomputation."""
    ensure_folder(df.sparkSession)
    return df.checkpoint(eager=True)
