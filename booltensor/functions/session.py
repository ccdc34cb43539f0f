"""Session settings that operators rely on."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession

LOCAL_ROWS = 1_000_000  # rows of two or three numbers up to which a table may pass through the driver


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The folder for checkpoints that the session names; where it names none, a temporary one, on a single machine only."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if named:
        if not sc.getCheckpointDir():
            sc.setCheckpointDir(named)
        return named
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    folder = "file://" + tempfile.mkdtemp(prefix="checkpoints-")
    sc.setCheckpointDir(folder)
    return folder


def hold(df: DataFrame, rows: int) -> DataFrame:
    """Cut the plan behind a table of a known size: as local rows while it is small, else by a reliable checkpoint."""
    if rows <= LOCAL_ROWS:
        return df.sparkSession.createDataFrame(df.toArrow())
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()
