"""Cutting a plan's lineage by a reliable checkpoint."""

from __future__ import annotations

import atexit
import shutil
import tempfile

from pyspark.sql import DataFrame


def cut(df: DataFrame) -> DataFrame:
    """``df`` from a reliable checkpoint in the session's folder; a folder of our own is set only where there is none, in local mode."""
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark._jsc.sc().getCheckpointDir().isDefined():
        master = spark.sparkContext.master
        if not master.startswith("local[") and master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        own = tempfile.mkdtemp(prefix="densefield-")
        atexit.register(shutil.rmtree, own, True)
        spark.sparkContext.setCheckpointDir("file://" + own)
    return df.checkpoint()
