"""Intermediate tables that survive the loss of executors.

Every table goes as Parquet below the folder the session names in ``spark.checkpoint.dir``; only where that is unset and
driver and tasks are one process (tests, a laptop) a folder of the local machine is used and removed at exit.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local: list[str] = []


def root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _local:
        _local.append(tempfile.mkdtemp(prefix="equicenter-"))
        atexit.register(shutil.rmtree, _local[0], ignore_errors=True)
    return f"file://{_local[0]}"


def keep(df: DataFrame, name: str = "t", *partition_by: str) -> DataFrame:
    """Write `df` once and read it back: cuts lineage, computes shared parts one time."""
    spark = df.sparkSession
    path = f"{root(spark)}/equicenter/{name}-{uuid.uuid4().hex}"
    df.write.partitionBy(*partition_by).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
