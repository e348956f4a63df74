"""Scratch tables below the cluster's shared checkpoint folder: they cut lineage and outlive lost executors."""

from __future__ import annotations

import atexit
import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_WRITTEN: list[tuple[SparkSession, str]] = []


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new folder that all executors share; a local temporary one only for a local master that names none."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = os.path.join(tempfile.gettempdir(), "checkpoints", f"local-{os.getpid()}")
    return f"{root.rstrip('/')}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def settled(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """df written to the shared folder and read again; deleted by ``cleared`` or when the driver ends."""
    path = scratch_path(df.sparkSession, name)
    df.write.partitionBy(*(partition_by or [])).parquet(path)
    _WRITTEN.append((df.sparkSession, path))
    return df.sparkSession.read.schema(df.schema).parquet(path)


@atexit.register
def cleared() -> None:
    """Delete all scratch tables of this driver: for long sessions, when no result that reads them is in use."""
    while _WRITTEN:
        spark, path = _WRITTEN.pop()
        try:
            jvm = spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # noqa: BLE001  the JVM may have ended already
            return
