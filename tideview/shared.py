"""The folder that all executors share."""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A new path in spark.checkpoint.dir. Where that is unset, a temporary folder becomes it if driver and tasks are one process; on a
    cluster it is an error, since executors of other machines would each write to disks of their own."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="tideview-")
        sc.setCheckpointDir(base)
    return f"{base.rstrip('/')}/tideview-{os.getpid()}-{uuid.uuid4().hex[:12]}"
