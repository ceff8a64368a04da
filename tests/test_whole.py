"""Queries take their length from the table: brute force on tables of another size than the SQL is compared on."""

import numpy as np
import pandas as pd
import pyarrow.parquet as pq
import pytest

from spectra import catalog, whole

SF = "/root/testdata/sf0.001"
LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"]


def events():
    return pq.read_table(f"{SF}/events.parquet").to_pandas().sort_values("event_id")["value"].to_numpy()


def padded(x, n):
    return np.concatenate([x, np.zeros(n - len(x))])


def run(spark, name, sf_dir=SF):
    df = catalog.queries()[name](spark, sf_dir).toPandas()
    return df.sort_values("idx") if "idx" in df.columns else df


def same(df, want, tolerance):
    assert len(df) == len(want)
    assert (df["idx"].to_numpy() == np.arange(len(want))).all()
    assert np.abs(df["re"].to_numpy() - want.real).max() <= tolerance
    if "im" in df.columns:
        assert np.abs(df["im"].to_numpy() - want.imag).max() <= tolerance


def test_lengths():
    assert [f(1000) for f in (whole.power_of_two, whole.power_of_four, whole.twice_power_of_four, whole.prime)] == [1024, 1024, 2048, 1009]
    assert [f(8192) for f in (whole.power_of_two, whole.power_of_four, whole.twice_power_of_four)] == [8192, 16384, 8192]


FORWARD = {
    1000: "four_step_relational four_step_unfused four_step_full_scratch four_step_roots_full four_step_roots_direct multi_step_three library_transform dft_naive sql_table_function".split(),
    1024: "four_step_pow2 min_scratch_even radix2_passes radix4_passes radix8_passes bitrev_passes autosort_passes".split(),
    2048: ["min_scratch_odd", "min_scratch_odd_row_batches"],
    1009: ["kernel_prime"],
}


@pytest.mark.parametrize("n,name", [(n, name) for n, names in FORWARD.items() for name in names])
def test_transforms(spark, n, name):
    same(run(spark, name), np.fft.fft(padded(events(), n)), 6e-4)


def test_other_points(spark):
    x = events()
    n, f = len(x), np.fft.fft(x)
    near = np.minimum(np.arange(n), n - np.arange(n)) <= n // 32
    box = padded(np.full(4, 0.25), n)
    for name, want in {
        "four_step_inverse_sign": np.fft.ifft(x) * n, "inverse_scaled": np.fft.ifft(x), "rfft": np.fft.rfft(x), "lowpass": np.where(near, f, 0), "fftshift": np.fft.fftshift(f), "correlate": np.fft.ifft(f * f.conj()),
        "convolve": np.fft.ifft(f * np.fft.fft(box)), "convolve_cogrouped": np.fft.ifft(f * np.fft.fft(box)), "rewritten_tree": 3 * x + 0j, "valid_points": x + 0j,
    }.items():
        same(run(spark, name), want, 6e-4)
    orders = pq.read_table(f"{SF}/orders.parquet").to_pandas().sort_values("o_orderkey")["o_custkey"].to_numpy()
    same(run(spark, "real_pair"), np.fft.fft(orders), 6e-4)


def test_spectra(spark):
    x = events()
    n, f = len(x), np.fft.fft(x)
    p = np.abs(f) ** 2
    bin17 = run(spark, "single_bin").iloc[0]
    assert abs(bin17.re - f[17].real) < 6e-4 and abs(bin17.im - f[17].imag) < 6e-4
    top = run(spark, "power_top_bins")
    assert set(top["idx"]) == set(sorted(range(n), key=lambda u: (-round(p[u], 3), u))[:10])
    edges = [1, n // 16, n // 4, n // 2 + 1]
    energy = run(spark, "band_energy").sort_values("band")
    assert list(energy["bins"]) == list(np.diff(edges))
    assert np.abs(energy["energy"] - [p[a:b].sum() for a, b in zip(edges, edges[1:])]).max() <= 0.51
    wide = run(spark, "pivoted_bands").iloc[0]
    assert abs(wide.low - p[1 : n // 16].sum()) <= 0.51 and abs(wide.high - p[n // 16 : n // 2 + 1].sum()) <= 0.51
    ranked = run(spark, "ranked_bins")
    half = p[1 : (n + 1) // 2]
    assert list(ranked["rank"]) == [1 + int((half > v).sum()) for v in half]


@pytest.mark.parametrize("name", [q for q in whole.queries() if "transpose" in q])
def test_transpositions(spark, name):
    lines = pq.read_table(f"{SF}/lineitem.parquet", columns=LINE_ORDER).to_pandas().sort_values(LINE_ORDER)["l_partkey"].to_numpy(float)
    square = name.split("transpose_")[1] in ("diagonal", "square", "square_pairs", "tile_expressions")
    n = whole.power_of_four(len(lines)) if square else whole.twice_power_of_four(len(lines))
    n2 = int((n if square else n // 2) ** 0.5)
    same(run(spark, name), padded(lines, n).reshape(n2, n // n2).T.ravel() + 0j, 0)


@pytest.fixture(scope="module")
def longer(tmp_path_factory):
    """10,500 events, more than the table has on which the SQL is compared."""
    d = tmp_path_factory.mktemp("longer")
    pd.DataFrame({"event_id": np.arange(10_500), "value": np.random.default_rng(5).normal(50, 20, 10_500).round(4)}).to_parquet(d / "events.parquet")
    return str(d)


def test_events_past_the_fixed_length(spark, longer):
    x = pd.read_parquet(f"{longer}/events.parquet")["value"].to_numpy()
    same(run(spark, "four_step_events", longer), np.fft.fft(x), 6e-4)
    same(run(spark, "round_trip", longer), x + 0j, 1e-6)
    same(run(spark, "pad_to_length", longer), padded(x, 16384) + 0j, 0)
    energy = run(spark, "parseval", longer).iloc[0]
    assert abs(energy.input_energy - (x**2).sum()) < 0.02 and abs(energy.output_energy - (x**2).sum()) < 0.02
    moving = run(spark, "moving_energy", longer)["moving"].to_numpy()
    assert len(moving) == 10_500 and np.abs(moving - np.convolve(x**2, np.ones(7), "same")).max() < 1e-3
    lag = run(spark, "lag_difference", longer)
    assert list(lag["idx"]) == list(range(1, 10_500)) and np.abs(lag["re"].to_numpy() - np.diff(x)).max() < 1e-5
    got = run(spark, "compare_methods", longer).iloc[0]
    assert (got.points, got.unmatched, bool(got.close)) == (10_500, 0, True)


def test_whole_tables_of_lines_and_orders(spark):
    orders = pq.read_table(f"{SF}/orders.parquet").to_pandas().sort_values("o_orderkey")["o_custkey"].to_numpy()
    same(run(spark, "six_step"), np.fft.fft(orders), 6e-3)
    t = pq.read_table(f"{SF}/lineitem.parquet", columns=[*LINE_ORDER, "l_discount"]).to_pandas().sort_values(LINE_ORDER)
    want = np.fft.fft(t["l_quantity"].to_numpy() + 1j * (t["l_discount"].to_numpy() * 100).round())
    for name in ("two_pass_dataset", "two_pass_indexed"):
        same(run(spark, name), want, 6e-3)


def test_whole_texts(spark, tmp_path):
    texts = ["", None, "a", "short text", "\u00e9\u4e2d\U0001f600z", "x" * 63, "long " * 40]
    pd.DataFrame({"doc_id": range(len(texts)), "text": texts}).to_parquet(tmp_path / "documents.parquet")
    got = catalog.queries()["text_signal"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == [(d, i, float(ord(ch))) for d, t in enumerate(texts) for i, ch in enumerate(t or "")]
