"""What users do with transforms: power, bands, dominant bins, filters, convolution, real input, resampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .methods import four_step
from .relational import join_range, sendable


def cmul(a: tuple[Column, Column], b: tuple[Column, Column]) -> tuple[Column, Column]:
    return a[0] * b[0] - a[1] * b[1], a[0] * b[1] + a[1] * b[0]


def cadd(a, b):
    return a[0] + b[0], a[1] + b[1]


def csub(a, b):
    return a[0] - b[0], a[1] - b[1]


def conj(a):
    return a[0], -a[1]


def cabs2(a) -> Column:
    return a[0] * a[0] + a[1] * a[1]


def carg(a) -> Column:
    return F.atan2(a[1], a[0])


def power(points: DataFrame) -> DataFrame:
    z = F.col("re"), F.col("im")
    return points.withColumns({"power": cabs2(z), "amplitude": F.sqrt(cabs2(z)), "phase": carg(z)})


def filter_bins(points: DataFrame, low: int, high: int) -> DataFrame:
    return points.where((F.col("idx") >= low) & (F.col("idx") < high))


def filter_residue(points: DataFrame, n2: int, residues: list[int]) -> DataFrame:
    """Bins of some columns only: they come from as many second-stage rows."""
    return points.where((F.col("idx") % n2).isin(residues))


def top_bins(points: DataFrame, k: int, by_series: bool = True) -> DataFrame:
    """The k strongest bins, ties to the smaller index."""
    z = power(points).select("series_id", "idx", "power")
    if not by_series:
        return z.orderBy(F.desc("power"), "series_id", "idx").limit(k)
    w = Window.partitionBy("series_id").orderBy(F.desc("power"), "idx")
    return z.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def band_energy(points: DataFrame, bands: DataFrame) -> DataFrame:
    """Energy in bands (band, lo, hi): a nested loop with few bands, a range join by buckets with many."""
    z = power(points)
    on = (F.col("idx") >= F.col("lo")) & (F.col("idx") < F.col("hi"))
    met = z.join(F.broadcast(bands), on) if sendable(bands, 1 << 12) else join_range(z, bands, "idx", "lo", "hi", 1 << 12)
    return met.groupBy("series_id", "band").agg(F.sum("power").alias("energy"), F.count("*").alias("bins"))


def lowpass(points: DataFrame, n: int, cut: int) -> DataFrame:
    """Bins further than ``cut`` from zero, either way, set to zero."""
    near = F.least(F.col("idx"), F.lit(n) - F.col("idx")) <= cut
    return points.withColumns({c: F.when(near, F.col(c)).otherwise(0.0) for c in ("re", "im")})


def _product(a: DataFrame, b: DataFrame, turn: bool) -> DataFrame:
    x, y = (F.col("a.re"), F.col("a.im")), (F.col("b.re"), F.col("b.im"))
    re, im = cmul(x, conj(y) if turn else y)
    return a.alias("a").join(b.alias("b"), ["series_id", "idx"]).select("series_id", "idx", re.alias("re"), im.alias("im"))


def convolve(a: DataFrame, b: DataFrame, n: int, **options) -> DataFrame:
    """Circular convolution: two transforms, a join of spectra, one back."""
    return four_step(_product(four_step(a, n, **options), four_step(b, n, **options), False), n, sign=1, scale=True, **options)


def correlate(a: DataFrame, b: DataFrame, n: int, **options) -> DataFrame:
    """Circular correlation: place s holds the sum of a[t + s] times the conjugate of b[t]."""
    return four_step(_product(four_step(a, n, **options), four_step(b, n, **options), True), n, sign=1, scale=True, **options)


def rfft(points: DataFrame, n: int, **options) -> DataFrame:
    """Bins 0..n/2 of a real signal; the rest are their conjugates."""
    return four_step(points.withColumn("im", F.lit(0.0)), n, **options).where(F.col("idx") <= n // 2)


def fftshift(points: DataFrame, n: int) -> DataFrame:
    """Index 0 in the middle."""
    return points.withColumn("idx", F.pmod(F.col("idx") + n // 2, F.lit(n)))


#: Points of a stretch of a series that one task holds, beside the edges that its windows reach over.
STRETCH = 1 << 16


def _stretches(points: DataFrame, before: int, after: int, length: int) -> DataFrame:
    """Points with the stretch ``s`` that they are in, and again with those whose windows they only reach into."""
    reached = F.sequence(F.greatest(F.lit(0).cast("long"), F.expr(f"(idx - {after}) div {length}")), F.expr(f"(idx + {before}) div {length}"))
    return points.withColumn("s", F.explode(reached))


def _own(points: DataFrame, length: int) -> DataFrame:
    return points.where(F.col("s") == F.expr(f"idx div {length}")).drop("s")


def moving_energy(points: DataFrame, before: int, after: int, stretch: int = STRETCH) -> DataFrame:
    """Energy of the points around each; a series, whose indexes are dense, is cut into stretches with their edges."""
    w = Window.partitionBy("series_id", "s").orderBy("idx").rowsBetween(-before, after)
    return _own(_stretches(power(points), before, after, stretch).withColumn("moving", F.sum("power").over(w)), stretch)


def cumulative_energy(points: DataFrame, stretch: int = STRETCH) -> DataFrame:
    """Energy up to each point: of its stretch up to it, and of the stretches before, one row each."""
    z = power(points).withColumn("s", F.expr(f"idx div {stretch}"))
    sums = z.groupBy("series_id", "s").agg(F.sum("power").alias("x"))
    earlier = Window.partitionBy("series_id").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.select("series_id", "s", F.coalesce(F.sum("x").over(earlier), F.lit(0.0)).alias("before"))
    w = Window.partitionBy("series_id", "s").orderBy("idx").rowsBetween(Window.unboundedPreceding, 0)
    return z.withColumn("own", F.sum("power").over(w)).join(before, ["series_id", "s"]).withColumn("cumulative", F.col("own") + F.col("before")).drop("own", "before", "s")


def decimate(points: DataFrame, q: int) -> DataFrame:
    return points.where(F.col("idx") % q == 0).withColumn("idx", F.expr(f"idx div {q}"))


def array_transform(length: int, sign: int = -1):
    """Column expressions (re, im) of the transform of short array columns ``re`` and ``im``, without Python."""
    import math

    def part(real: bool) -> Column:
        c, s = (f"array({','.join(repr(f(sign * 2 * math.pi * k / length)) + 'D' for k in range(length))})" for f in (math.cos, math.sin))
        at = f"(k * t) % {length} + 1"
        x, y = f"element_at({c}, cast({at} as int))", f"element_at({s}, cast({at} as int))"
        term = f"re[t] * {x} - im[t] * {y}" if real else f"re[t] * {y} + im[t] * {x}"
        return F.expr(f"transform(sequence(0, {length - 1}), k -> aggregate(sequence(0, {length - 1}), 0D, (acc, t) -> acc + {term}))")

    return part(True), part(False)


def rank_bins(points: DataFrame, buckets: int = 4) -> DataFrame:
    """Bins with their rank, dense rank and quantile bucket by power within the series."""
    w = Window.partitionBy("series_id").orderBy(F.desc("power"))
    tie = Window.partitionBy("series_id").orderBy(F.desc("power"), "idx")
    return power(points).withColumns({"rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "bucket": F.ntile(buckets).over(tie)})


def lag_diff(points: DataFrame, stretch: int = STRETCH) -> DataFrame:
    """Difference of each point from the one before; stretches share the point before their first."""
    w = Window.partitionBy("series_id", "s").orderBy("idx")
    rows = _stretches(points, 1, 0, stretch)
    return _own(rows.withColumns({c: F.col(c) - F.lag(c).over(w) for c in ("re", "im")}), stretch).where(F.col("re").isNotNull())


def range_energy(df: DataFrame, ts: str, value: str, by: str, seconds: int) -> DataFrame:
    """Energy of the rows of the same key within ``seconds`` before each row, by time and not by rows."""
    w = Window.partitionBy(by).orderBy("_us").rangeBetween(-seconds * 1_000_000, 0)
    return df.withColumn("_us", F.unix_micros(F.col(ts).cast("timestamp"))).withColumn("energy", F.sum(F.col(value) ** 2).over(w)).drop("_us")


def sample_points(points: DataFrame, fraction: float, seed: int = 0) -> DataFrame:
    """A Bernoulli sample, for profiling."""
    return points.sample(False, fraction, seed)


def pivot_bands(energies: DataFrame, bands: list[int]) -> DataFrame:
    """One row a series, one column a band."""
    return energies.groupBy("series_id").pivot("band", bands).agg(F.sum("energy"))


def rfft_pair(a: DataFrame, b: DataFrame, n: int, **options) -> tuple[DataFrame, DataFrame]:
    """Two real signals by one complex transform: a + i b, taken apart by the symmetry of real spectra."""
    both = a.select("series_id", "idx", "re").join(b.select("series_id", "idx", F.col("re").alias("im")), ["series_id", "idx"])
    z = four_step(both, n, **options)
    other = z.select("series_id", F.pmod(F.lit(n) - F.col("idx"), F.lit(n)).alias("idx"), F.col("re").alias("re2"), F.col("im").alias("im2"))
    j = z.join(other, ["series_id", "idx"])
    first = j.select("series_id", "idx", ((F.col("re") + F.col("re2")) / 2).alias("re"), ((F.col("im") - F.col("im2")) / 2).alias("im"))
    second = j.select("series_id", "idx", ((F.col("im") + F.col("im2")) / 2).alias("re"), ((F.col("re2") - F.col("re")) / 2).alias("im"))
    return first, second


def convolve_cogrouped(a: DataFrame, b: DataFrame, length: int) -> DataFrame:
    """Circular convolution of whole short series, one pair of series a group: no spectra are shuffled."""
    import numpy as np
    import pyarrow as pa

    from ..functions import kernels

    def run(key, left, right):
        spectra = []
        for t in (left, right):
            order = np.argsort(t.column("idx").to_numpy())
            if len(order) != length:
                raise ValueError("both series need all their points")
            spectra.append(kernels.transform(*(t.column(c).to_numpy()[order][None] for c in ("re", "im"))))
        (p, q), (r, s) = spectra
        re, im = kernels.transform(p * r - q * s, p * s + q * r, 1)
        return pa.table({"series_id": pa.array(np.full(length, key[0].as_py())), "idx": pa.array(np.arange(length)), "re": pa.array(re[0] / length), "im": pa.array(im[0] / length)})

    pick = lambda df: df.select("series_id", "idx", "re", "im").groupBy("series_id")
    return pick(a).cogroup(pick(b)).applyInArrow(run, "series_id long, idx long, re double, im double")
