"""The folder that all executors share."""

from __future__ import annotations

import tempfile

from pyspark.sql import SparkSession


def set_checkpoint_dir(spark: SparkSession) -> str:
    """The checkpoint folder: that of the session, else a temporary one where driver and executors are one process. On a cluster it
    has to be set, as executors don't see each other's folders."""
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir is not set; it has to be a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="anonspark-")
    spark.sparkContext.setCheckpointDir(folder)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()
