"""Where streams keep files, results and checkpoints: the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession


def folder_for(spark: SparkSession) -> str:
    """A fresh folder in spark.checkpoint.dir; a temporary one only where that is unset and all runs on this machine, as in tests."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared and not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir names no folder that all executors share")
    return f"{(shared or tempfile.mkdtemp(prefix='events-')).rstrip('/')}/events-{uuid.uuid4().hex}"
