"""Rates, ratios, errors and what a finished plan shows of its exchanges."""

from __future__ import annotations

import os
import re
import statistics
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def flop_credit(m: int) -> int:
    """Operations credited to a forward and an inverse transform of 2**m points, whatever the method executes."""
    return 10 * m * (1 << m)


def mflops(m: int, seconds: float) -> float:
    return flop_credit(m) / seconds / 1e6


def speedup(rate_p: float, rate_1: float) -> float:
    return rate_p / rate_1


def io_penalty(external: float, memory: float) -> float:
    return external / memory


def count_exchanges(df: DataFrame) -> int:
    """Exchanges of the physical plan before it runs."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"^[\s:+*()\d-]*Exchange ", plan, re.M))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: largest absolute difference and relative distance of two vectors on (series_id, idx)."""
    j = a.alias("a").join(b.alias("b"), ["series_id", "idx"], "full_outer")
    gap2 = (F.col("a.re") - F.col("b.re")) ** 2 + (F.col("a.im") - F.col("b.im")) ** 2
    norm2 = F.col("b.re") ** 2 + F.col("b.im") ** 2
    return j.agg(F.count("*").alias("points"), F.sum(F.col("a.re").isNull().cast("int") + F.col("b.re").isNull().cast("int")).alias("unmatched"), F.sqrt(F.max(gap2)).alias("max_abs"), F.sqrt(F.sum(gap2) / F.sum(norm2)).alias("rel_l2"))


def parseval(x: DataFrame, spectrum: DataFrame, n: int) -> DataFrame:
    """One row: the input's energy and the spectrum's over n."""
    energy = lambda df: F.sum(F.col("re") ** 2 + F.col("im") ** 2)
    return x.agg(energy(x).alias("input_energy")).join(spectrum.agg((energy(spectrum) / n).alias("output_energy")))


def cpu_seconds() -> float:
    """CPU time so far of this process and all its descendants, the engine and its Python workers, on one machine."""
    parent, used = {}, {}
    tick = os.sysconf("SC_CLK_TCK")
    for name in os.listdir("/proc"):
        if name.isdigit():
            try:
                with open(f"/proc/{name}/stat") as f:
                    fields = f.read().rsplit(")", 1)[1].split()
            except OSError:
                continue
            parent[int(name)], used[int(name)] = int(fields[1]), sum(map(int, fields[11:15])) / tick
    own, todo = 0.0, [os.getpid()]
    while todo:
        pid = todo.pop()
        own += used.get(pid, 0.0)
        todo += [child for child, of in parent.items() if of == pid]
    return own


def run_pair(points: DataFrame, n: int, method, **options) -> tuple[float, float]:
    """Wall and CPU seconds of a forward and an inverse transform."""
    start, cpu = time.time(), cpu_seconds()
    forward = method(points, n, sign=-1, **options)
    method(forward, n, sign=1, **options).write.format("noop").mode("overwrite").save()
    return time.time() - start, cpu_seconds() - cpu


def time_pair(points: DataFrame, n: int, method, trials: int = 3, **options) -> float:
    """Mean seconds of a forward and an inverse transform, after one that isn't counted."""
    return time_methods(points, n, {"one": (method, options)}, trials)["one"]["mean"]


def time_methods(points: DataFrame, n: int, methods: dict, trials: int = 10, after=None) -> dict:
    """Of each method (function, options): mean, spread (standard deviation) and least wall seconds, mean CPU seconds.

    One pair of each isn't counted; then every trial runs all methods, beginning with another one each time.
    """
    took: dict = {name: [] for name in methods}
    names = list(methods)
    for trial in range(-1, trials):
        turn = max(trial, 0) % len(names)
        for name in names[turn:] + names[:turn]:
            fn, options = methods[name]
            pair = run_pair(points, n, fn, **options)
            if after:
                after()
            if trial >= 0:
                took[name].append(pair)
    out = {}
    for name, pairs in took.items():
        wall = [w for w, _ in pairs]
        out[name] = {"mean": statistics.fmean(wall), "sd": statistics.stdev(wall) if len(wall) > 1 else 0.0, "least": min(wall), "cpu": statistics.fmean(c for _, c in pairs)}
    return out


def exchange_stats(df: DataFrame) -> list[dict]:
    """Runs ``df`` and lists its exchanges: bytes and records written, and partitions."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    out: list[dict] = []

    def metric(node, name: str) -> int:
        found = node.metrics().get(name)
        return int(found.get().value()) if found.isDefined() else 0

    def walk(node) -> None:
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind == "ShuffleExchangeExec":
            out.append({"partitions": node.outputPartitioning().numPartitions(), "bytes": metric(node, "shuffleBytesWritten"), "records": metric(node, "shuffleRecordsWritten")})
        for i in range(node.children().size()):
            walk(node.children().apply(i))
        return None

    walk(qe.executedPlan())
    return out
