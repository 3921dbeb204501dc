"""Staged tables in the shared checkpoint folder, and broadcasts behind a size check."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BROADCAST_ROWS = 500_000
BROADCAST_BYTES = 24 << 20


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own only where it is unset, as in tests."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    return known.rstrip("/") if known else "file:///tmp/checkpoints/corpusql"


def stage(df: DataFrame, name: str, *keys: str) -> DataFrame:
    """Write df once and read it back: lineage ends there, and lost executors cost no recomputation."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    w = df.write.option("compression", "zstd")
    (w.partitionBy(*keys) if keys else w).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint for a staged table of few enough rows and bytes of files; larger ones are shuffled."""
    plan = df._jdf.queryExecution().optimizedPlan()
    small = int(str(plan.stats().sizeInBytes())) <= BROADCAST_BYTES
    return F.broadcast(df) if small and df.count() <= rows else df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
