"""Shared storage of intermediate tables."""

from __future__ import annotations

import tempfile
import uuid
from functools import cache

from pyspark.sql import DataFrame, SparkSession


@cache
def local_folder() -> str:
    """A folder of this machine, for sessions without a shared one: tests in local mode."""
    return f"file://{tempfile.mkdtemp(prefix='worldtop-shared-')}"


def shared_folder(spark: SparkSession) -> str:
    """A folder that driver and executors share, in spark.checkpoint.dir; a local one where that is unset and Spark runs on this machine alone."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the cluster shares")
        root = local_folder()
    return f"{root.rstrip('/')}/worldtop-{uuid.uuid4().hex}"


def kept(df: DataFrame, path: str | None = None) -> DataFrame:
    """Write df as Parquet and read it back, which cuts its lineage."""
    spark = df.sparkSession
    path = path or shared_folder(spark)
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
