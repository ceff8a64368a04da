"""Connected components of an edge table by alternating star contractions, with one written table a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Places over which the edges of one node are spread.
SALTS = 8


def _met(edges: DataFrame, low: DataFrame) -> DataFrame:
    """Edges (u, v) with the minimum m of u; those of a hub meet it in several places."""
    low = low.select(F.col("u").alias("n"), "m", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("t"))
    out = edges.withColumn("s", F.pmod(F.xxhash64("v"), F.lit(SALTS)).cast("int"))
    return out.join(low, (F.col("u") == F.col("n")) & (F.col("s") == F.col("t"))).where("v <> m")


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m"), F.max("v").alias("far")).where("far > u").select("u", F.least("m", "u").alias("m"))
    return _met(both.where("v > u"), low).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    low = edges.groupBy("u").agg(F.min("v").alias("m"), F.max("v").alias("far"))
    moved = _met(edges, low.where("m < far")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionAll(low.select("u", F.col("m").alias("v"))).distinct()


def _state(edges: DataFrame) -> tuple:
    """Changes with the edge set: its size and two sums that don't depend on the order."""
    h = F.xxhash64("u", "v")
    return tuple(edges.agg(F.count("*"), F.sum(F.shiftright(h, 20)), F.sum(h.bitwiseAND(F.lit((1 << 40) - 1)))).first())


def components(edges: DataFrame, a: str, b: str, label: str = "components") -> DataFrame:
    """(node, component): the smallest id of each component of the undirected edges (a, b). Ids are longs.

    Nodes that only have edges to themselves are left out; null ends are ignored. Each round is a pair of grouped
    minima, so a node with very many edges is aggregated before the shuffle and never held in one task.
    """
    mark = common.written()
    at = common.materialize(edges.where(f"`{a}` <> `{b}`").select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), label)
    before = _state(at)
    while before[0]:
        at = common.materialize(_small_star(_large_star(at)), label)
        common.discard_since(edges.sparkSession, mark, keep=1)
        now = _state(at)
        if now == before:
            break
        before = now
    low = at.groupBy("u").agg(F.min("v").alias("component")).withColumnRenamed("u", "node")
    roots = low.select(F.col("component").alias("node"), "component").distinct()
    return low.unionAll(roots)
