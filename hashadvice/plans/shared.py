"""The folder that driver and executors share, for checkpoints."""

from __future__ import annotations

import tempfile

from pyspark.sql import SparkSession


def shared_base(spark: SparkSession) -> str:
    """spark.checkpoint.dir; on a local master where that is unset, a temporary folder."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="hashadvice-")
    return base.rstrip("/")


def ensure_checkpoints(spark: SparkSession) -> None:
    """Make DataFrame.checkpoint() work."""
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(shared_base(spark))
