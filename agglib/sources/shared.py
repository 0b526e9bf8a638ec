"""Cutting lineage through the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession, purpose: str) -> str:
    """A fresh folder under the session's checkpoint folder; a temporary one only where none is set."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not base:
        base = tempfile.mkdtemp(prefix="agglib-shared-")
        sc.setCheckpointDir(base)
        atexit.register(shutil.rmtree, base, True)
    return f"{base.rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


#: Bytes of a table, by its rows and columns, up to which it is broadcast.
BROADCAST_BYTES = 64 << 20


def small(df: DataFrame, rows: int) -> DataFrame:
    """df with a broadcast hint if so many rows of its columns are few enough bytes; without one beyond."""
    each = 16 + sum(64 if f.dataType.simpleString() == "string" else 16 for f in df.schema.fields)
    return F.broadcast(df) if rows * each <= BROADCAST_BYTES else df


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared folder."""
    sc = spark.sparkContext
    at = sc._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def materialise(df: DataFrame, purpose: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write df to the shared folder and read it again."""
    path = shared_dir(df.sparkSession, purpose)
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    # With partition columns the reader puts them last; select restores the order.
    return df.sparkSession.read.schema(df.schema).parquet(path).select(*df.columns)
