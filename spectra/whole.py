"""Registered queries that apply every method, variant and baseline to whole tables.

Lengths come from the tables. Where a method needs a power of two, a square or a prime, zeros follow the last point up to
the next such length.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from . import oracles
from .functions import udf
from .operators import methods, spectrum, transpose
from .plans import digits, rewrites
from .plans.planner import choose_factors, choose_levels, plan_transform
from .sources import signals

_Q: dict = {}
_SQL: dict[str, str] = {}


def any_length(n: int) -> int:
    return n


def power_of_two(n: int) -> int:
    return 1 << max(0, n - 1).bit_length()


def power_of_four(n: int) -> int:
    return 1 << -(-max(0, n - 1).bit_length() // 2) * 2


def twice_power_of_four(n: int) -> int:
    return 2 * power_of_four(-(-n // 2))


def prime(n: int) -> int:
    n = max(2, n)
    while any(n % d == 0 for d in range(2, int(n**0.5) + 1)):
        n += 1
    return n


def whole(points, length=any_length):
    """All points, with zeros up to a fitting length, and that length."""
    have = points.count()
    n = length(have)
    return (points if n == have else signals.fit_length(points, n)), n


def _rounded(df, d, cols=("re", "im"), keep=("series_id", "idx")):
    return df.select(*[k for k in keep if k in df.columns], *[(F.round(c, d) + F.lit(0.0)).alias(c) for c in cols])


def _put(name: str, fn, sql: str | None = None) -> None:
    fn.__name__ = name
    _Q[name] = fn
    if sql:
        _SQL[name] = sql


def _events(name: str, fn, length=any_length, decimals: int = 3, sql: str | None = None, **oracle) -> None:
    def run(spark, sf_dir):
        return _rounded(fn(*whole(signals.events_value(spark, sf_dir), length)), decimals)

    _put(name, run, sql or oracles.whole(oracles.EVENTS, decimals, length.__name__, **oracle))


def _chirp(x, n):
    rows = methods.rows_of(x, F.lit(0).cast("long"), F.col("idx"))
    return methods.points_of(methods.batch_fft(rows, n), F.col("pos"))


def _three(n: int) -> list[int]:
    factors = choose_levels(n)
    return factors if len(factors) > 2 else [*choose_factors(factors[0]), factors[1]]


def _triple(x, n):
    plan = plan_transform(n, "two_pass")
    return rewrites.build(rewrites.simplify(rewrites.Scale(3.0, rewrites.Transform(plan.inverse(), rewrites.Transform(plan, rewrites.Source(x))))))


_events("four_step_pow2", lambda x, n: methods.four_step(x, n, kernel="inplace", vec_rows=8), power_of_two)
_events("four_step_relational", methods.four_step_relational)
_events("four_step_unfused", lambda x, n: methods.four_step(x, n, fuse_twiddle=False))
_events("four_step_inverse_sign", lambda x, n: methods.four_step(x, n, sign=1), sign=1)
_events("inverse_scaled", methods.inverse, decimals=6, sign=1, scale=True)
_events("four_step_full_scratch", lambda x, n: methods.four_step(x, n, root_scheme="full", io_rows=64))
_events("four_step_roots_full", lambda x, n: methods.four_step(x, n, root_scheme="full"))
_events("four_step_roots_direct", lambda x, n: methods.four_step(x, n, root_scheme="direct"))
_events("multi_step_three", lambda x, n: methods.multi_step(x, n, _three(n)))
_events("min_scratch_even", lambda x, n: methods.minimal_scratch(x, n, vec_rows=4), power_of_four)
_events("min_scratch_odd", methods.minimal_scratch, twice_power_of_four)
_events("min_scratch_odd_row_batches", lambda x, n: methods.minimal_scratch(x, n, deinterleave="row_batches", store="memory"), twice_power_of_four)
_events("library_transform", methods.library_fft)
_events("kernel_prime", _chirp, prime)
_events("radix2_passes", lambda x, n: methods.radix_passes(x, n, 2), power_of_two)
_events("radix4_passes", lambda x, n: methods.radix_passes(x, n, 4), power_of_two)
_events("radix8_passes", lambda x, n: methods.radix_passes(x, n, 8), power_of_two)
_events("bitrev_passes", methods.bitrev_passes, power_of_two)
_events("autosort_passes", methods.autosort_passes, power_of_two)
_events("dft_naive", methods.dft_naive, sql=oracles.by_definition(oracles.EVENTS, 3))
_events("rfft", spectrum.rfft, where="idx <= n // 2")
_events("lowpass", lambda x, n: spectrum.lowpass(methods.four_step(x, n), n, n // 32), columns="series_id, idx, " + ", ".join(f"case when least(idx, n - idx) <= n // 32 then round({c}, 3) + 0.0 else 0.0 end as {c}" for c in ("re", "im")))
_events("fftshift", lambda x, n: spectrum.fftshift(methods.four_step(x, n), n), columns="series_id, (idx + n // 2) % n as idx, round(re, 3) + 0.0 as re, round(im, 3) + 0.0 as im")
# the sums of a circular correlation and convolution, without transforms
_CORRELATED = f"""with x as ({oracles.EVENTS}), p as (select count(*) as n from x),
f as (select (a.t + n - b.t) % n as idx, sum(a.re * b.re) as re from x a, x b, p group by 1)
select 0::bigint as series_id, idx, round(re, 4) + 0.0 as re, 0.0 as im from f"""
_CONVOLVED = f"""with x as ({oracles.EVENTS}), p as (select count(*) as n from x)
select 0::bigint as series_id, (t + i) % n as idx, round(sum(re * 0.25), 4) + 0.0 as re, 0.0 as im from x, p, range(0, 4) r(i) group by 2"""


def _real(fn):
    """Results of real signals, whose imaginary parts are rounding errors."""
    return lambda x, n: fn(x, n).withColumn("im", F.lit(0.0))


_events("correlate", _real(lambda x, n: spectrum.correlate(x, x, n)), decimals=4, sql=_CORRELATED)
_events("rewritten_tree", _triple, decimals=6, sql=f"select series_id, t as idx, round(3 * re, 6) + 0.0 as re, 0.0 as im from ({oracles.EVENTS})")
_events("valid_points", signals.validate_points, decimals=9, sql=f"select series_id, t as idx, round(re, 9) + 0.0 as re, im from ({oracles.EVENTS})")


def _box(x, n):
    return signals.signal_from_table(x.sparkSession.range(n), F.col("id"), F.when(F.col("id") < 4, 0.25).otherwise(0.0))


_events("convolve", _real(lambda x, n: spectrum.convolve(x, _box(x, n), n)), decimals=4, sql=_CONVOLVED)
_events("convolve_cogrouped", _real(lambda x, n: spectrum.convolve_cogrouped(x, _box(x, n), n)), decimals=4, sql=_CONVOLVED)


def _bands(spark, n: int, edges: list[int]):
    return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(zip(edges, edges[1:], strict=False))], "band long, lo long, hi long")


def _power_top_bins(spark, sf_dir):
    z = spectrum.power(methods.four_step(*whole(signals.events_value(spark, sf_dir))))
    return z.withColumn("p", F.round("power", 3)).orderBy(F.desc("p"), "idx").limit(10).select("idx", F.round("power", 0).alias("power"))


def _band_energy(spark, sf_dir):
    x, n = whole(signals.events_value(spark, sf_dir))
    bands = _bands(spark, n, [1, n // 16, n // 4, n // 2 + 1])
    return spectrum.band_energy(methods.four_step(x, n), bands).select("band", F.round("energy", 0).alias("energy"), "bins")


def _pivoted_bands(spark, sf_dir):
    x, n = whole(signals.events_value(spark, sf_dir))
    wide = spectrum.pivot_bands(spectrum.band_energy(methods.four_step(x, n), _bands(spark, n, [1, n // 16, n // 2 + 1])), [0, 1])
    return wide.select("series_id", F.round("0", 0).alias("low"), F.round("1", 0).alias("high"))


def _ranked_bins(spark, sf_dir):
    x, n = whole(signals.events_value(spark, sf_dir))
    z = spectrum.rank_bins(spectrum.filter_bins(methods.four_step(x, n), 1, (n + 1) // 2))
    return z.select("idx", *[F.col(c).cast("long").alias(c) for c in ("rank", "dense_rank", "bucket")])


def _real_pair(spark, sf_dir):
    """Events and orders, the shorter with zeros up to the length of the longer."""
    orders = signals.signal_from_table(signals.load_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), F.col("o_orderkey"), F.col("o_custkey"))
    x = signals.events_value(spark, sf_dir)
    n = max(x.count(), orders.count())
    return _rounded(spectrum.rfft_pair(*(signals.fit_length(p, n) for p in (x, orders)), n)[1], 3, keep=("idx",))


def _single_bin(spark, sf_dir):
    x, n = whole(signals.events_value(spark, sf_dir))
    re, im = udf.dft_bin(F.col("idx"), F.col("re"), F.col("im"), 17, n)
    return x.agg(re.alias("re"), im.alias("im")).select(F.lit(17).cast("long").alias("k"), (F.round("re", 3) + 0.0).alias("re"), (F.round("im", 3) + 0.0).alias("im"))


def _sql_table_function(spark, sf_dir):
    udf.register(spark)
    signals.events_value(spark, sf_dir).createOrReplaceTempView("whole_event_points")
    return spark.sql("select idx, round(re, 3) + 0.0D as re, round(im, 3) + 0.0D as im from spectrum(table(whole_event_points) partition by series_id order by idx)")


def _text_signal(spark, sf_dir):
    docs = signals.load_table(spark, sf_dir, "documents", ["doc_id", "text"])
    return signals.text_signal(docs, "doc_id", "text").select("series_id", "idx", "re")


_F = oracles.transform(oracles.EVENTS)
_POWER = f"{_F}, w as (select idx, n, re * re + im * im as power from f)"
_put("power_top_bins", _power_top_bins, f"{_POWER} select idx, round(power, 0) as power from w order by round(power, 3) desc, idx limit 10")
_put("band_energy", _band_energy, f"{_POWER}, b as (select unnest([0, 1, 2])::bigint as band, unnest([1, n // 16, n // 4])::bigint as lo, unnest([n // 16, n // 4, n // 2 + 1])::bigint as hi from p_f) select band, round(sum(power), 0) as energy, count(*)::bigint as bins from w, b where idx >= lo and idx < hi group by band")
_put("pivoted_bands", _pivoted_bands, f"{_POWER} select 0::bigint as series_id, round(sum(power) filter (where idx >= 1 and idx < n // 16), 0) as low, round(sum(power) filter (where idx >= n // 16 and idx < n // 2 + 1), 0) as high from w")
_put("ranked_bins", _ranked_bins, f"{_POWER}, h as (select idx, power from w where idx >= 1 and idx < (n + 1) // 2) select idx, rank() over (order by power desc)::bigint as rank, dense_rank() over (order by power desc)::bigint as dense_rank, ntile(4) over (order by power desc, idx)::bigint as bucket from h")
_put("single_bin", _single_bin, f"with x as ({oracles.EVENTS}), p as (select count(*) as n from x) select 17::bigint as k, round(sum(re * cos(-2 * pi() * ((17 * t) % n) / n)), 3) + 0.0 as re, round(sum(re * sin(-2 * pi() * ((17 * t) % n) / n)), 3) + 0.0 as im from x, p")
_put("sql_table_function", _sql_table_function, oracles.whole(oracles.EVENTS, 3, columns="idx, round(re, 3) + 0.0 as re, round(im, 3) + 0.0 as im"))
_PAIR = f"select series_id, t, re, im from ({oracles.ORDERS}) union all select 0, (select count(*) from orders) + i, 0.0, 0.0 from (select unnest(range(0, greatest(0, (select count(*) from events) - (select count(*) from orders)))) as i)"
_put("real_pair", _real_pair, oracles.whole(_PAIR, 3, columns="idx, round(re, 3) + 0.0 as re, round(im, 3) + 0.0 as im"))
_put("text_signal", _text_signal, "select doc_id::bigint as series_id, i::bigint as idx, unicode(substr(text, (i + 1)::bigint, 1))::double as re from (select doc_id, text, unnest(range(0, length(text))) as i from documents)")


def _matrix(name: str, fn, tall: bool) -> None:
    """Part keys of all line items as a matrix, square or twice as tall as wide, transposed."""

    def run(spark, sf_dir):
        lines = signals.with_dense_index(signals.load_table(spark, sf_dir, "lineitem", signals.LINE_ORDER), signals.LINE_ORDER)
        x, n = whole(signals.signal_from_table(lines, F.col("idx"), F.col("l_partkey")), twice_power_of_four if tall else power_of_four)
        n2 = int((n // 2 if tall else n) ** 0.5)
        return fn(x, n // n2, n2).select("idx", "re")

    _put(name, run, oracles.transposed("twice_power_of_four" if tall else "power_of_four"))


def _tiled(turn, least: int):
    """Tiles of a side of ``least`` at least, and about 32 of them a side."""

    def run(x, n1, n2):
        b = min(n2, max(least, n2 // 32))
        return transpose.points_from_tiles(turn(transpose.tiles_of(x, n1, n2, b), n2 // b, b), n2, b)

    return run


def _digits(lg_block: int, lg_buffer: int):
    def run(x, n1, n2):
        return transpose.apply_digits(x, digits.plan_digits(n1.bit_length() - 1, n2.bit_length() - 1, lg_block, lg_buffer), lg_block, lg_buffer)

    return run


_matrix("transpose_naive", transpose.naive_points, True)
_matrix("transpose_diagonal", lambda x, n1, n2: transpose.diagonal_keys(x, n1), False)
_matrix("transpose_square", _tiled(lambda t, half, b: transpose.square(t), 32), False)
_matrix("transpose_square_pairs", _tiled(lambda t, half, b: transpose.square_pairs(t), 32), False)
_matrix("transpose_tile_expressions", _tiled(lambda t, half, b: transpose.turn_expressions(t), 32), False)
_matrix("transpose_two_to_one_cycles", _tiled(transpose.two_to_one, 16), True)
_matrix("transpose_two_to_one_row_batches", _tiled(lambda t, half, b: transpose.two_to_one(t, half, b, "row_batches"), 16), True)
_matrix("transpose_digits_two_passes", _digits(6, 9), True)
_matrix("transpose_digits_one_pass", _digits(5, 10), True)


def queries():
    return dict(_Q)


def oracle_sql():
    return dict(_SQL)
