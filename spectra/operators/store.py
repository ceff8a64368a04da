"""What lies between two passes: Parquet in the shared folder (external), or executor memory."""

from __future__ import annotations

import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame


def shared_dir(spark) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    return (found or spark.conf.get("spark.sql.warehouse.dir") + "/_scratch").rstrip("/")


def materialize(df: DataFrame, store: str = "parquet") -> DataFrame:
    """``parquet``: written blocks, read back. ``memory``: kept by the executors, with a disk copy where memory ends."""
    if store == "memory":
        kept = df.persist(StorageLevel.MEMORY_AND_DISK)
        kept.count()
        return kept
    path = f"{shared_dir(df.sparkSession)}/pass-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
