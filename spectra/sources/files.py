"""Readers and writers of signals in common formats; schemas are given, never inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.stages import order_physical
from ..schemas import POINTS


def read_points(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "text":  # one value a line; lines are numbered by dense index first
        raise ValueError("text has no index: read values with read_values and give them one")
    return spark.read.schema(POINTS).format(fmt).load(path)


def read_values(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``index<TAB>value`` of a text file."""
    parts = F.split("value", "\t")
    return spark.read.text(path).select(F.lit(0).cast("long").alias("series_id"), parts[0].cast("long").alias("idx"), parts[1].cast("double").alias("re"), F.lit(0.0).alias("im"))


def write_points(points: DataFrame, path: str, fmt: str = "parquet", by_series: bool = False, physical: bool = False, mode: str = "errorifexists") -> None:
    out = order_physical(points) if physical else points
    writer = out.write.mode(mode).format(fmt)
    (writer.partitionBy("series_id") if by_series else writer).save(path)


def write_bucketed(points: DataFrame, table: str, n2: int, buckets: int) -> None:
    """A table bucketed by output column, for later joins on it without an exchange."""
    points.withColumn("col", F.col("idx") % n2).write.mode("overwrite").bucketBy(buckets, "series_id", "col").sortBy("idx").saveAsTable(table)
