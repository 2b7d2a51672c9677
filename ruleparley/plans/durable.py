"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Rows of a board or candidate table that may be broadcast; beyond, it is joined by shuffle.
BROADCAST_ROWS = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a local folder only where it is unset and the master is local."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return (found or "file:///tmp/checkpoints").rstrip("/")


def counted(df: DataFrame) -> tuple[DataFrame, int]:
    """Write and read back, and the number of rows, counted as they are written."""
    path = f"{shared_dir(df.sparkSession)}/ruleparley/{uuid.uuid4().hex}"
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), int(seen.get["n"])


def durable(df: DataFrame) -> DataFrame:
    """Write and read back: lineage ends here, and a lost executor takes nothing with it."""
    return counted(df)[0]


def small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """df with a broadcast hint if its row count, checked, allows it."""
    n = df.count() if rows is None else rows
    return F.broadcast(df) if n <= BROADCAST_ROWS else df
