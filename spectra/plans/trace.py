"""Order in which blocks are fetched and stored by a digit plan, and strides of in-memory methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.transpose import _moved, digit_permute
from .digits import DigitStage


def io_trace(spark: SparkSession, plan: list[DigitStage], lg_block: int, m: int) -> DataFrame:
    """(pass, op, seq, block): the block that the seq-th buffer block comes from or goes to."""
    blocks = spark.range(1 << (m - lg_block)).select(F.col("id").alias("seq"), F.shiftleft("id", lg_block).alias("at"))
    out = None
    for number, (a, b) in enumerate(zip(plan, plan[1:], strict=False)):
        if a.space.startswith("memory") and b.space.startswith("memory"):
            continue
        fetch = b.space.startswith("memory")
        perm = _moved(b.perm, a.perm) if fetch else _moved(a.perm, b.perm)
        part = blocks.select(F.lit(number // 3 + 1).alias("pass"), F.lit("fetch" if fetch else "store").alias("op"), "seq", F.shiftright(digit_permute(F.col("at"), perm), lg_block).alias("block"))
        out = part if out is None else out.unionByName(part)
    return out


def strides(trace: DataFrame) -> DataFrame:
    """Trace with the distance to the block before."""
    from pyspark.sql import Window

    w = Window.partitionBy("pass", "op").orderBy("seq")
    return trace.withColumn("stride", F.col("block") - F.lag("block").over(w))
