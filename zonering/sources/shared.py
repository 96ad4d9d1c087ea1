"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path below ``spark.checkpoint.dir``. Only a session of one machine may leave it unset (tests); it gets a temporary folder."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir is unset: executors would write to folders that others cannot read")
        base = "file://" + tempfile.mkdtemp(prefix="zonering-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/zonering/{label}-{uuid.uuid4().hex}"


def shared_table(df: DataFrame, label: str) -> DataFrame:
    """df written and read back, which cuts its lineage and outlives lost executors."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Rows of metadata (leaves, nodes, owners) that may be broadcast.
MAX_SENT = 200_000


def sent(df: DataFrame, rows: int) -> DataFrame:
    """df, made of so many rows, hinted for broadcast if these are few."""
    return F.broadcast(df) if rows <= MAX_SENT else df
