"""A data source of row batches: ``spark.read.format("spectra_blocks")`` gives the rows of an n1 x n2 matrix of a
generated signal, one partition a batch of ``io_rows`` rows, so the first stage of a transform needs no exchange."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schemas import ROWS


class _Batch(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__((low, high))
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n1, self.n2, self.b = (int(options[k]) for k in ("n1", "n2", "io_rows"))
        self.kind, self.at = options.get("kind", "tone"), int(options.get("at", 1))

    def partitions(self):
        return [_Batch(low, min(low + self.b, self.n1)) for low in range(0, self.n1, self.b)]

    def _value(self, t: int) -> tuple[float, float]:
        n = self.n1 * self.n2
        if self.kind == "impulse":
            return (1.0 if t == self.at else 0.0), 0.0
        angle = 2 * math.pi * (t * self.at % n) / n
        return math.cos(angle), math.sin(angle)

    def read(self, partition):
        for j in range(partition.low, partition.high):
            cells = [self._value(j + self.n1 * k) for k in range(self.n2)]
            yield 0, j, [x for x, _ in cells], [y for _, y in cells]


class RowBatchSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spectra_blocks"

    def schema(self) -> str:
        return ROWS

    def reader(self, schema):
        return _Reader(self.options)


def read_batches(spark: SparkSession, n1: int, n2: int, io_rows: int, **options) -> DataFrame:
    spark.dataSource.register(RowBatchSource)
    return spark.read.format("spectra_blocks").options(n1=n1, n2=n2, io_rows=io_rows, **options).load()


def two_pass_from_batches(rows: DataFrame, n1: int, n2: int, io_rows: int, sign: int = -1) -> DataFrame:
    """Two passes over rows that already lie in batches: the first works partition by partition, so one exchange is left."""
    import numpy as np

    from ..functions import kernels, roots
    from ..operators import stages
    from ..plans.planner import plan_transform
    from ..schemas import TILES

    plan = plan_transform(n1 * n2, "two_pass", n1=n1, n2=n2, io_rows=io_rows, sign=sign)
    sent = rows.sparkSession.sparkContext.broadcast(roots.scheme(plan.roots, n1, n2, sign))

    def batch_tiles(series: int, held: list):
        held.sort()
        j = np.array([r for r, _, _ in held])
        re, im = kernels.transform(np.array([x for _, x, _ in held]), np.array([y for _, _, y in held]), sign, plan.kernel)
        c, s = sent.value.rows(j)
        return stages.tile_rows(series, re * c - im * s, re * s + im * c, int(j[0]) // io_rows, io_rows).to_batches()

    def run(iterator):
        held, at = [], None
        for batch in iterator:
            for series, row, re, im in zip(*(batch.column(c).to_pylist() for c in ("series_id", "row", "re", "im")), strict=True):
                if at is not None and at != (series, row // io_rows):
                    yield from batch_tiles(at[0], held)
                    held = []
                at = (series, row // io_rows)
                held.append((row, re, im))
        if held:
            yield from batch_tiles(at[0], held)

    return stages.column_batch_stage(rows.mapInArrow(run, TILES), plan)
