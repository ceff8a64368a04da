"""Joins and groupings that users of transforms need around them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


#: Rows of a table that may be sent to every task.
MAX_SENT_ROWS = 1 << 20


def sendable(b: DataFrame, most: int = MAX_SENT_ROWS) -> bool:
    """Whether a table has no more rows than may be sent to every task; counts no further than that."""
    return b.limit(most + 1).count() <= most


def join_hash_broadcast(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    """By sending the right side, if it is small enough; else by the engine's choice."""
    return a.join(b.hint("broadcast") if sendable(b) else b, on, how)


def join_shuffle_hash(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def join_sort_merge(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def join_nested_loop(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition; for a small right side, which is checked."""
    if not sendable(b):
        raise ValueError("the right side is too large for a nested loop; give an equality or a range")
    return a.join(F.broadcast(b), condition)


def join_range(points: DataFrame, bands: DataFrame, value: str, low: str, high: str, bucket: int) -> DataFrame:
    """low <= value < high, by equal buckets and a residual test: no loop over all pairs."""
    cut = bands.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / bucket), F.floor((F.col(high) - 1) / bucket))))
    return points.withColumn("_b", F.floor(F.col(value) / bucket)).join(cut, "_b").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_b")


def join_asof(left: DataFrame, right: DataFrame, left_ts: str, right_ts: str, value: str, by: list[str] | None = None, tie: str | None = None) -> DataFrame:
    """Left rows with the last right ``value`` at or before their time: one sort of the union, one pass."""
    by = by or []
    keys = [F.col(c) for c in by] or [F.lit(0)]
    l = left.select(*by, F.col(left_ts).alias("_t"), F.lit(1).alias("_side"), F.lit(0).cast("long").alias("_tie"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"), F.struct(*left.columns).alias("_row"))
    r = right.select(*by, F.col(right_ts).alias("_t"), F.lit(0).alias("_side"), (F.col(tie).cast("long") if tie else F.lit(0).cast("long")).alias("_tie"), F.col(value).alias("_v"), F.lit(None).cast(l.schema["_row"].dataType).alias("_row"))
    w = Window.partitionBy(*keys).orderBy("_t", "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    out = l.unionByName(r).withColumn("_last", F.last("_v", True).over(w)).where("_side = 1")
    return out.select("_row.*", F.col("_last").alias(value))


def join_interval(left: DataFrame, right: DataFrame, left_ts: str, right_ts: str, seconds: int, by: list[str]) -> DataFrame:
    """Pairs whose times differ by at most ``seconds``, by buckets of that width and a residual test."""
    at = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    r = right.withColumn("_b", F.explode(F.array(at(right_ts) - 1, at(right_ts), at(right_ts) + 1)))
    gap = F.abs(F.unix_micros(F.col(left_ts).cast("timestamp")) - F.unix_micros(F.col(right_ts).cast("timestamp")))
    return left.withColumn("_b", at(left_ts)).join(r, [*by, "_b"]).where(gap <= seconds * 1_000_000).drop("_b")


def join_semi(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def join_anti(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def cube_energy(df: DataFrame, dims: list[str], value: str) -> DataFrame:
    return df.cube(*dims).agg(F.sum(F.col(value) ** 2).alias("energy"), F.count("*").alias("n"))


def rollup_energy(df: DataFrame, dims: list[str], value: str) -> DataFrame:
    return df.rollup(*dims).agg(F.sum(F.col(value) ** 2).alias("energy"), F.count("*").alias("n"))


def grouping_sets_energy(df: DataFrame, sets: list[list[str]], value: str) -> DataFrame:
    dims = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in dims]).agg(F.sum(F.col(value) ** 2).alias("energy"), F.count("*").alias("n"))


def agg_distinct(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.countDistinct(col).alias("distinct"))


def agg_approx_distinct(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.approx_count_distinct(col).alias("distinct"))


def agg_percentile(df: DataFrame, keys: list[str], col: str, q: float) -> DataFrame:
    return df.groupBy(*keys).agg(F.percentile(col, F.lit(q)).alias("percentile"))


def common_bins(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("idx").intersect(b.select("idx"))


def missing_bins(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("idx").exceptAll(b.select("idx"))


def union_signals(*parts: DataFrame) -> DataFrame:
    """Signals under new series numbers 0, 1, .."""
    out = None
    for i, p in enumerate(parts):
        p = p.withColumn("series_id", F.lit(i).cast("long"))
        out = p if out is None else out.unionByName(p)
    return out
