"""Functions for SQL: array transforms, a single bin as an aggregate, and table functions. ``register`` puts them in a session."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernels
from .memory import deinterleave_cycles

_ARRAY = T.ArrayType(T.DoubleType())
PAIR = T.StructType([T.StructField("re", _ARRAY), T.StructField("im", _ARRAY)])


def _table(**fields) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])




def _arrays(re: pd.Series, im: pd.Series, sign: int, scale: bool) -> pd.DataFrame:
    out_re, out_im = [None] * len(re), [None] * len(re)
    sizes = np.array([-1 if a is None else len(a) for a in re])
    for size in np.unique(sizes[sizes > 0]):
        own = np.flatnonzero(sizes == size)
        x, y = kernels.transform(np.stack(re.iloc[own].tolist()).astype(float), np.stack(im.iloc[own].tolist()).astype(float), sign)
        by = 1 / size if scale else 1.0
        for i, a, b in zip(own, x * by, y * by, strict=True):
            out_re[i], out_im[i] = a, b
    return pd.DataFrame({"re": out_re, "im": out_im})


@F.pandas_udf(PAIR)
def fft_array(re: pd.Series, im: pd.Series) -> pd.DataFrame:
    return _arrays(re, im, -1, False)


@F.pandas_udf(PAIR)
def ifft_array(re: pd.Series, im: pd.Series) -> pd.DataFrame:
    return _arrays(re, im, 1, True)


@F.pandas_udf(_ARRAY)
def rfft_power(re: pd.Series) -> pd.Series:
    out = _arrays(re, re.map(lambda a: None if a is None else np.zeros(len(a))), -1, False)
    return pd.Series([None if a is None else (a**2 + b**2)[: len(a) // 2 + 1] for a, b in zip(out.re, out.im, strict=True)])


@F.pandas_udf(T.DoubleType())
def spectral_energy(re: pd.Series, im: pd.Series) -> float:
    """Grouped aggregate."""
    return float((re**2 + im**2).sum())


def dft_bin(idx, re, im, k: int, n: int, sign: int = -1):
    """Aggregate columns (re, im) of one bin, in the engine's own expressions."""
    angle = F.pmod(idx * k, F.lit(n)) / F.lit(float(n)) * F.lit(sign * 2 * np.pi)
    return F.sum(re * F.cos(angle) - im * F.sin(angle)), F.sum(re * F.sin(angle) + im * F.cos(angle))


@F.arrow_udf(PAIR)
def fft_array_arrow(re: pa.Array, im: pa.Array) -> pa.Array:
    """The same on Arrow arrays, without pandas."""
    out = _arrays(pd.Series([None if v is None else np.array(v) for v in re.to_pylist()]), pd.Series([None if v is None else np.array(v) for v in im.to_pylist()]), -1, False)
    kind = pa.list_(pa.float64())
    return pa.StructArray.from_arrays([pa.array(out.re.tolist(), kind), pa.array(out.im.tolist(), kind)], ["re", "im"])


@F.udtf(returnType=_table(cycle_id=T.LongType(), step=T.IntegerType(), src=T.LongType(), dst=T.LongType()))
class ColumnCycles:
    def eval(self, n_cols: int, half: int):
        for c, moves in enumerate(deinterleave_cycles(n_cols, half)):
            for s, (src, dst) in enumerate(moves):
                yield c, s, src, dst


@F.udtf(returnType=_table(stage=T.IntegerType(), space=T.StringType(), perm=T.ArrayType(T.IntegerType())))
class DigitPlan:
    def eval(self, lg_rows: int, lg_cols: int, lg_block: int, lg_buffer: int):
        from ..plans.digits import plan_digits

        for s in plan_digits(lg_rows, lg_cols, lg_block, lg_buffer):
            yield s.stage, s.space, list(s.perm)


@F.udtf(returnType=_table(idx=T.LongType(), re=T.DoubleType(), im=T.DoubleType()))
class Spectrum:
    """Transform of a table argument's (idx, re, im), partitioned by series and ordered by idx."""

    def __init__(self):
        self.re, self.im = [], []

    def eval(self, row):
        self.re.append(row["re"])
        self.im.append(row["im"])

    def terminate(self):
        if self.re:
            x, y = kernels.transform(np.array([self.re], float), np.array([self.im], float))
            yield from zip(range(len(self.re)), x[0].tolist(), y[0].tolist(), strict=True)


#: Scalar functions in the engine's own expressions, no Python: roots of unity, digit permutations, reversed bits.
SCALAR = {
    "root_re(j BIGINT, k BIGINT, n BIGINT) RETURNS DOUBLE": "cos(-2 * pi() * (pmod(j * k, n) / n))",
    "root_im(j BIGINT, k BIGINT, n BIGINT) RETURNS DOUBLE": "sin(-2 * pi() * (pmod(j * k, n) / n))",
    "digit_permute(idx BIGINT, perm ARRAY<INT>) RETURNS BIGINT": "aggregate(sequence(0, size(perm) - 1), 0L, (acc, p) -> acc + shiftleft(shiftright(idx, element_at(perm, p + 1)) & 1L, p))",
    "bit_reverse(idx BIGINT, m INT) RETURNS BIGINT": "cast(conv(reverse(lpad(bin(idx), m, '0')), 2, 10) as bigint)",
}


def register(spark: SparkSession) -> None:
    for head, body in SCALAR.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    for name, fn in (("fft_array", fft_array), ("fft_array_arrow", fft_array_arrow), ("ifft_array", ifft_array), ("rfft_power", rfft_power), ("spectral_energy", spectral_energy)):
        spark.udf.register(name, fn)
    for name, fn in (("column_cycles", ColumnCycles), ("digit_plan", DigitPlan), ("spectrum", Spectrum)):
        spark.udtf.register(name, fn)
