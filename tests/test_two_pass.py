"""The two-pass method on stored blocks: memory, layouts, reading through the map, and plans for very long vectors."""

import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from spectra.functions import memory, roots
from spectra.operators import methods, two_pass
from spectra.operators.store import materialize
from spectra.plans import cost, planner
from spectra.sources import signals


def signal(n, seed=1):
    rng = np.random.default_rng(seed)
    return rng.normal(size=n) + 1j * rng.normal(size=n)


def as_points(spark, z, series=0):
    return spark.createDataFrame([(series, i, float(v.real), float(v.imag)) for i, v in enumerate(z)], "series_id long, idx long, re double, im double")


def as_vector(df):
    rows = sorted((r.idx, r.re + 1j * r.im) for r in df.collect())
    assert [i for i, _ in rows] == list(range(len(rows)))
    return np.array([v for _, v in rows])


@pytest.mark.parametrize(("b", "w"), [(1, 5), (2, 2), (3, 4), (4, 3), (8, 8), (5, 1)])
def test_wide_and_tall_transpositions_in_place(b, w):
    x = np.random.default_rng(0).normal(size=(b, b * w))
    want, own = x.T.copy(), x.copy()
    out = memory.wide_inplace(own)
    assert (out == want).all() and np.shares_memory(out, own)
    back = memory.tall_inplace(out)
    assert (back == x).all() and np.shares_memory(back, own)


def test_passes_keep_within_the_cells_of_the_formula():
    """Both passes with all savings: 2 (b + 5) r cells and 4 r more, for the products of one row and its roots."""
    r, b = 4096, 64
    plan = two_pass.plan_blocks(r * r, n1=r, n2=r, b=b, vec_rows=1, kernel="inplace")
    tracemalloc.start()
    table = roots.scheme("dynamic", r, r, -1)
    buffer = np.zeros((r, b)), np.zeros((r, b))
    re, im = two_pass.first_pass(*buffer, 0, plan, table)
    two_pass.second_pass(re.reshape(r, b), im.reshape(r, b), plan)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert table.cells == 8 * r
    assert peak <= 8 * (cost.two_pass_cells(b, r) + 4 * r) + 100_000


@pytest.mark.parametrize(("n1", "n2", "b"), [(8, 8, 2), (16, 8, 8), (8, 16, 4), (12, 18, 6), (6, 10, 2)])
@pytest.mark.parametrize("layout", ["indexed", "dataset"])
def test_stored_results(spark, n1, n2, b, layout):
    z = signal(n1 * n2)
    plan = two_pass.plan_blocks(n1 * n2, n1=n1, n2=n2, b=b)
    stored = two_pass.two_pass_stored(as_points(spark, z), plan, layout, "memory")
    assert sorted(r.block for r in stored.select("block").collect()) == list(range(n1 * n2 // b))
    assert np.abs(as_vector(two_pass.read_blocks(stored, plan, layout)) - np.fft.fft(z)).max() < 1e-10
    cells = stored.select("block", F.posexplode("re").alias("o", "x")).select((F.col("block") * b + F.col("o")).alias("a"), "x").collect()
    at = {r.a: r.x for r in cells}
    want = np.fft.fft(z).real
    place = [r.p for r in spark.range(n1 * n2).select(two_pass.locate(F.col("id"), n1, n2, b).alias("p"), "id").orderBy("id").collect()]
    assert all(abs(at[place[u] if layout == "indexed" else u] - want[u]) < 1e-10 for u in range(n1 * n2))
    if layout == "indexed":  # the first pass leaves every batch in the blocks that it was fetched from
        one = two_pass.pass_one(as_points(spark, z), plan).select("block").collect()
        assert sorted(r.block for r in one) == list(range(n1 * n2 // b))


def test_stored_input_and_bands(spark):
    z = signal(48 * 32)
    plan = two_pass.plan_blocks(48 * 32, n1=48, n2=32, b=16)
    blocks = materialize(two_pass.to_blocks(as_points(spark, z), 16), "memory")
    stored = materialize(two_pass.pass_two(two_pass.pass_one(blocks, plan), plan), "memory")
    band = two_pass.read_blocks(stored, plan, "indexed", 100, 131).orderBy("idx").collect()
    want = np.fft.fft(z)[100:131]
    assert [r.idx for r in band] == list(range(100, 131)) and np.abs([r.re + 1j * r.im for r in band] - want).max() < 1e-10
    with pytest.raises(Exception, match="missing or repeated"):
        two_pass.pass_two(blocks.where("block <> 3"), plan, "dataset").collect()


def test_differs_from_the_four_step_in_its_records(spark):
    x = signals.generated(spark, 4096, "tone", 3)
    plans = [df._jdf.queryExecution().executedPlan().toString() for df in (methods.two_pass(x, 4096), methods.four_step(x, 4096))]
    assert "block" in plans[0] and "tile_row" not in plans[0] and "tile_row" in plans[1]
    assert np.abs(as_vector(methods.two_pass(as_points(spark, signal(35)), 35)) - np.fft.fft(signal(35))).max() < 1e-11


def test_physical_order_without_a_sample(spark):
    from spectra.operators import stages

    z = signal(1000)
    out = methods.two_pass(as_points(spark, z), 1000, scratch="dataset")
    assert "rangepartitioning" not in out._jdf.queryExecution().executedPlan().toString()
    assert np.abs(as_vector(stages.assert_ordered(out)) - np.fft.fft(z)).max() < 1e-10


def test_very_long_vectors():
    """At 2**42 points two factors don't fit a buffer; three leave batches and tiles of 64 rows and more."""
    n = 1 << 42
    assert 32 * planner.LEAST_ROWS * max(planner.choose_factors(n)) > planner.TASK_BYTES
    factors = planner.choose_levels(n)
    assert factors == [1 << 14] * 3
    assert planner.choose_io_rows(max(factors), n // max(factors)) == 0 or planner.TASK_BYTES // (32 * max(factors)) >= 64
    n1, n2 = planner.choose_block_factors(1 << 30)
    assert planner.choose_block_rows(n1, n2, 1000) >= 32


def test_multi_step_takes_the_planners_factors(spark, monkeypatch):
    monkeypatch.setattr(planner, "TASK_BYTES", 32 * 64 * 40)
    z = signal(8000, 4)
    out = methods.two_pass(as_points(spark, z), 8000)
    assert out._jdf.queryExecution().executedPlan().toString().count("FlatMapGroupsInArrow") >= 3
    assert np.abs(as_vector(out) - np.fft.fft(z)).max() < 1e-9
