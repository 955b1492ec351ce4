"""Cutting lineage by tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}
#: Bytes of a row group of what is cut. A writer holds one in memory, a reader its columns, in every task at a time.
ROW_GROUP = 8 << 20


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh path under spark.checkpoint.dir; where that is unset a temporary folder in local mode (tests), elsewhere an
    error."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not base:
        if "dir" not in _own:
            keep = tempfile.TemporaryDirectory(prefix="pathsieve-")
            atexit.register(keep.cleanup)
            _own["dir"] = f"file://{keep.name}"
        base = _own["dir"]
    return f"{base.rstrip('/')}/pathsieve-{label}-{uuid.uuid4().hex}"


def cut(df: DataFrame, label: str = "cut", partition_by: list[str] | None = None) -> DataFrame:
    """Write df and read it again: short plans for loops, and nothing to recompute when an executor is lost."""
    path = shared_path(df.sparkSession, label)
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.option("parquet.block.size", ROW_GROUP).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
