"""Folders that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession


def shared_path(spark: SparkSession, name: str = "") -> str:
    """A fresh path below spark.checkpoint.dir. Where that is unset, a local folder serves a local session; on a cluster it is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir isn't set: executors need a folder that they share")
        root = "file://" + tempfile.mkdtemp(prefix="pairlens-")
    return f"{root.rstrip('/')}/{name}{'-' if name else ''}{uuid.uuid4().hex}"
