"""Materialised intermediate tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame


def scratch_dir(spark) -> str:
    """The folder the cluster names in spark.checkpoint.dir; a temporary one only where driver and executors are one process."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("winjoin.scratch.dir", None)
    if not root:
        master = spark.sparkContext.master
        if not master.startswith("local"):
            raise ValueError(f"set spark.checkpoint.dir to a folder that all executors of {master} share")
        root = "file://" + tempfile.mkdtemp(prefix="winjoin-")
        spark.conf.set("winjoin.scratch.dir", root)
    return root.rstrip("/")


#: Run-time setting under which a query's shuffle files are removed when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def write_out(df: DataFrame, name: str) -> DataFrame:
    """df as a written table: lineage ends there, and the shuffle files that made it go at once."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)
