"""Where written stores of the workloads live: below the cluster's shared checkpoint folder, each written once a session."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import SparkSession

_written: dict[tuple, str] = {}


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh path below spark.checkpoint.dir; without one a folder of this machine will do only where all tasks run on it."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = f"file://{tempfile.gettempdir()}/checkpoints"
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def once(spark: SparkSession, name: str, key: tuple, write: Callable[[str], object]) -> str:
    """The path of what ``write`` made for this key in this session."""
    full = (spark.sparkContext.applicationId, name, *key)
    if full not in _written:
        path = shared_dir(spark, name)
        write(path)
        _written[full] = path
    return _written[full]
