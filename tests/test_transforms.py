import numpy as np
import pytest
from pyspark.sql import functions as F

from spectra.functions import udf
from spectra.operators import methods, relational, spectrum, stages
from spectra.plans import measures
from spectra.sources import blocks_source, files, signals


def points(spark, z, series=0):
    rows = [(series, i, float(v.real), float(v.imag)) for i, v in enumerate(z)]
    return spark.createDataFrame(rows, "series_id long, idx long, re double, im double")


def vector(df):
    return np.array([r.re + 1j * r.im for r in sorted(df.collect(), key=lambda r: r.idx)])


def noise(n, seed=0):
    r = np.random.default_rng(seed)
    return r.normal(size=n) + 1j * r.normal(size=n)


ALL = {
    "four_step": methods.four_step, "two_pass": methods.two_pass, "six_step": methods.six_step, "relational": methods.four_step_relational, "library": methods.library_fft, "naive": methods.dft_naive,
}


@pytest.mark.parametrize("name", ALL)
@pytest.mark.parametrize("n", [1, 2, 13, 30, 64])
def test_methods(spark, name, n):
    z = noise(n)
    for sign in (-1, 1):
        got = vector(ALL[name](points(spark, z), n, sign=sign))
        want = np.fft.fft(z) if sign < 0 else np.fft.ifft(z) * n
        assert np.abs(got - want).max() < 1e-9


@pytest.mark.parametrize("n,b", [(64, 2), (64, 8), (128, 4), (2, 1), (8, 1)])
@pytest.mark.parametrize("store", ["parquet", "memory"])
def test_minimal_scratch(spark, n, b, store):
    z = noise(n)
    assert np.abs(vector(methods.minimal_scratch(points(spark, z), n, io_rows=b, vec_rows=1, store=store)) - np.fft.fft(z)).max() < 1e-9


@pytest.mark.parametrize("factors", [[2, 2, 2, 2], [4, 4], [8, 2], [3, 5, 2], [30], [5, 1, 6]])
def test_any_factors(spark, factors):
    n = int(np.prod(factors))
    z = noise(n)
    assert np.abs(vector(methods.multi_step(points(spark, z), n, factors)) - np.fft.fft(z)).max() < 1e-9
    assert np.abs(vector(methods.passes(points(spark, z), n, factors)) - np.fft.fft(z)).max() < 1e-9


@pytest.mark.parametrize("options", [{"io_rows": 1}, {"io_rows": 3, "vec_rows": 2}, {"io_rows": 100}, {"n1": 1, "n2": 60}, {"n1": 60, "n2": 1}, {"n1": 12}, {"root_scheme": "full"}, {"root_scheme": "direct"}, {"kernel": "library"}])
def test_four_step_options(spark, options):
    z = noise(60)
    assert np.abs(vector(methods.four_step(points(spark, z), 60, **options)) - np.fft.fft(z)).max() < 1e-9


def test_closed_forms(spark):
    n = 32
    assert np.allclose(vector(methods.four_step(signals.generated(spark, n, "impulse"), n)), 1)
    assert np.allclose(vector(methods.four_step(signals.generated(spark, n, "constant"), n)), n * np.eye(n)[0])
    assert np.allclose(vector(methods.four_step(signals.generated(spark, n, "tone", 5), n)), n * np.eye(n)[5], atol=1e-9)
    assert np.allclose(vector(methods.four_step(signals.generated(spark, n, "alternating"), n)), n * np.eye(n)[n // 2])


def test_several_series(spark):
    a, b = noise(24, 1), noise(24, 2)
    out = methods.two_pass(points(spark, a, 5).unionByName(points(spark, b, -3)), 24)
    assert np.allclose(vector(out.where("series_id = 5")), np.fft.fft(a)) and np.allclose(vector(out.where("series_id = -3")), np.fft.fft(b))


def test_round_trip_and_energy(spark):
    z = noise(100)
    x = points(spark, z)
    assert methods.round_trip(x, 100).agg(F.max("err")).first()[0] < 1e-12
    e = measures.parseval(x, methods.four_step(x, 100), 100).first()
    assert e.input_energy == pytest.approx(e.output_energy, rel=1e-12)
    c = measures.compare(methods.two_pass(x, 100), methods.library_fft(x, 100)).first()
    assert c.unmatched == 0 and c.max_abs < 1e-11


def test_physical_order(spark):
    out = stages.order_physical(methods.four_step(points(spark, noise(64)), 64), 4)
    assert [r.idx for r in out.collect()] == list(range(64))


def test_exchange_counts(spark):
    x = signals.generated(spark, 256, "tone", 3)
    assert measures.count_exchanges(methods.four_step(x, 256)) == 2
    assert measures.count_exchanges(methods.two_pass(x, 256, scratch="dataset")) == 3
    assert measures.count_exchanges(methods.radix_passes(x, 256, 2)) == 8
    assert measures.count_exchanges(blocks_source.two_pass_from_batches(blocks_source.read_batches(spark, 16, 16, 4), 16, 16, 4)) == 1


def test_row_batch_source(spark):
    got = vector(blocks_source.two_pass_from_batches(blocks_source.read_batches(spark, 8, 16, 3, at=7), 8, 16, 3))
    assert np.allclose(got, 128 * np.eye(128)[7], atol=1e-9)


def test_bad_input_raises(spark):
    x = points(spark, noise(16))
    for bad in (x.where("idx <> 3"), x.unionByName(x.where("idx = 3")), x.withColumn("re", F.when(F.col("idx") == 2, None).otherwise(F.col("re")))):
        with pytest.raises(ValueError):
            signals.validate_points(bad, 16)
    with pytest.raises(Exception, match="once"):
        methods.four_step(x.where("idx <> 3"), 16).collect()
    assert signals.validate_points(x, 16).count() == 16


def test_empty_input(spark):
    assert methods.four_step(points(spark, noise(16)).where("false"), 16).count() == 0


def test_pad_and_dense_index(spark):
    assert signals.fit_length(points(spark, noise(5)), 8).count() == 8 and signals.fit_length(points(spark, noise(9)), 8, "truncate").count() == 8
    df = spark.createDataFrame([(i * 7 % 101, f"v{i}") for i in range(101)], "k long, v string").repartition(5)
    assert all(r.idx == r.k for r in signals.with_dense_index(df, ["k"]).collect())


def test_convolution_and_correlation(spark):
    a, b = noise(16, 3), noise(16, 4)
    x, y = points(spark, a), points(spark, b)
    assert np.allclose(vector(spectrum.convolve(x, y, 16)), [sum(a[t] * b[(s - t) % 16] for t in range(16)) for s in range(16)])
    assert np.allclose(vector(spectrum.correlate(x, y, 16)), [sum(a[(t + s) % 16] * b[t].conj() for t in range(16)) for s in range(16)])


def test_sql_functions(spark):
    udf.register(spark)
    r = spark.sql("select fft_array(array(1d, 0d, 0d), array(0d, 0d, 0d)) as z, rfft_power(array(1d, 1d)) as p").first()
    assert r.z.re == pytest.approx([1, 1, 1]) and r.p == pytest.approx([4, 0])
    assert spark.sql("select * from column_cycles(8, 4)").count() == 6
    assert spark.sql("select * from digit_plan(8, 7, 6, 9)").count() == 7
    points(spark, noise(8)).createOrReplaceTempView("pts")
    got = spark.sql("select * from spectrum(table(pts) partition by series_id order by idx)")
    assert np.allclose(vector(got), np.fft.fft(noise(8)))
    re, im = udf.dft_bin(F.col("idx"), F.col("re"), F.col("im"), 3, 8)
    row = spark.table("pts").agg(re.alias("a"), im.alias("b")).first()
    assert row.a + 1j * row.b == pytest.approx(np.fft.fft(noise(8))[3])


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_files(spark, tmp_path, fmt):
    z = noise(10)
    files.write_points(points(spark, z), str(tmp_path / fmt), fmt, physical=True)
    assert np.allclose(vector(files.read_points(spark, str(tmp_path / fmt), fmt)), z)


def test_locate_is_a_permutation(spark):
    at = [r[0] for r in spark.range(60).select(methods.locate(F.col("id"), 6, 10, 2)).collect()]
    assert sorted(at) == list(range(60))


def test_asof_and_top(spark):
    left = spark.createDataFrame([(1,), (5,), (9,)], "t long")
    right = spark.createDataFrame([(2, 20), (5, 50), (7, 70)], "u long, v long")
    assert [(r.t, r.v) for r in relational.join_asof(left, right, "t", "u", "v").orderBy("t").collect()] == [(1, None), (5, 50), (9, 70)]
    top = spectrum.top_bins(points(spark, np.array([1, 3, 2, 3])), 2).orderBy("rank").collect()
    assert [r.idx for r in top] == [1, 3]


def test_arrow_function(spark):
    udf.register(spark)
    r = spark.sql("select fft_array_arrow(array(1d, 2d), array(0d, 0d)) as z").first()
    assert r.z.re == pytest.approx([3, -1])


def test_real_pairs_and_cogrouped_convolution(spark):
    a, b = noise(20, 5).real, noise(20, 6).real
    x, y = points(spark, a + 0j), points(spark, b + 0j)
    p, q = spectrum.rfft_pair(x, y, 20)
    assert np.allclose(vector(p), np.fft.fft(a)) and np.allclose(vector(q), np.fft.fft(b))
    assert np.allclose(vector(spectrum.convolve_cogrouped(x, y, 20)), np.fft.ifft(np.fft.fft(a) * np.fft.fft(b)))


def test_rewrites(spark):
    from spectra.plans import rewrites
    from spectra.plans.planner import plan_transform

    z = noise(24)
    s, plan = rewrites.Source(points(spark, z)), plan_transform(24, "two_pass")
    there = rewrites.Transform(plan, s)
    assert rewrites.simplify(rewrites.Transform(plan.inverse(), there)) == s
    two = rewrites.simplify(rewrites.Sum((there, there)))
    assert isinstance(two, rewrites.Transform) and np.allclose(vector(rewrites.build(two)), 2 * np.fft.fft(z))
    scaled = rewrites.simplify(rewrites.Transform(plan, rewrites.Scale(3.0, s)))
    assert isinstance(scaled, rewrites.Scale) and np.allclose(vector(rewrites.build(scaled)), 3 * np.fft.fft(z))
    assert spark.range(1).select(rewrites.plan_map(plan)).first()[0]["n1"] == "6" and '"n": 24' in rewrites.plan_json(plan)


def test_order_is_checked(spark):
    out = stages.order_physical(points(spark, noise(64)), 4)
    assert stages.assert_ordered(out) is out
    with pytest.raises(ValueError):
        stages.assert_ordered(out.sortWithinPartitions(F.desc("idx")))


def test_windows_over_bins(spark):
    x = points(spark, np.array([3, 1, 3, 2]))
    r = {q.idx: (q.rank, q.dense_rank, q.bucket) for q in spectrum.rank_bins(x, 2).collect()}
    assert r == {0: (1, 1, 1), 2: (1, 1, 1), 3: (3, 2, 2), 1: (4, 3, 2)}
    assert [q.re for q in spectrum.lag_diff(x).orderBy("idx").collect()] == [-2, 2, -1]
    bands = spark.createDataFrame([(0, 0, 2), (1, 2, 4)], "band long, lo long, hi long")
    wide = spectrum.pivot_bands(spectrum.band_energy(x, bands), [0, 1]).first()
    assert (wide["0"], wide["1"]) == (10, 13)
    assert spectrum.sample_points(x, 1.0).count() == 4


def test_exchanges_carry_tiles_not_points(spark):
    first, second = sorted(measures.exchange_stats(methods.two_pass(points(spark, noise(1024)), 1024)), key=lambda e: -e["records"])
    assert first["records"] == 1024 and second["records"] <= 64 and second["bytes"] > 0
