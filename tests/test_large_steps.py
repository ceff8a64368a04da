"""Queries that used to fail on larger tables."""

import numpy as np
from pyspark.sql import functions as F

from spectra import catalog
from spectra.operators import methods
from spectra.plans import measures
from spectra.sources import signals


def _repeats(df) -> int:
    """Rows that the plan's explodes put out when ``df`` runs."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    total = 0

    def walk(node) -> None:
        nonlocal total
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind == "GenerateExec":
            total += int(node.metrics().get("numOutputRows").get().value())
        for i in range(node.children().size()):
            walk(node.children().apply(i))
        return None

    walk(qe.executedPlan())
    return total


def test_relational_steps_repeat_points_by_their_short_factors(spark):
    n = 14_400
    x = signals.generated(spark, n, "chirp")
    got = methods.four_step_relational(x, n)
    assert measures.count_exchanges(got) == 2
    assert _repeats(got) <= 60 * n  # 240 times n with factors of 120
    c = measures.compare(got, methods.library_fft(x, n)).first()
    assert c.points == n and c.unmatched == 0 and c.rel_l2 < 1e-12


def test_definition_in_blocks_of_places_and_bins(spark, monkeypatch):
    monkeypatch.setattr(methods, "NAIVE_POINTS", 512)
    monkeypatch.setattr(methods, "NAIVE_BINS", 256)
    monkeypatch.setattr(methods, "NAIVE_AT_ONCE", 100)
    n = 1500
    x = signals.generated(spark, n, "chirp")
    got = methods.dft_naive(x, n)
    assert _repeats(got) <= 6 * n  # n a point before
    c = measures.compare(got, methods.library_fft(x, n)).first()
    assert c.points == n and c.unmatched == 0 and c.rel_l2 < 1e-12


def test_definition_repeats_blocks_and_not_points(spark):
    """The points of a block travel as one row, and few roots are evaluated a bin."""
    n = 70_000
    x = signals.generated(spark, n, "chirp")
    got = methods.dft_naive(x, n)
    assert _repeats(got) <= 100  # 3 a point before
    c = measures.compare(got, methods.library_fft(x, n)).first()
    assert c.points == n and c.unmatched == 0 and c.rel_l2 < 1e-12


def test_definition_of_several_series(spark, monkeypatch):
    """Complex and real series, places that are missing, met twice, null or beyond the end; either sign."""
    monkeypatch.setattr(methods, "NAIVE_POINTS", 30)
    monkeypatch.setattr(methods, "NAIVE_BINS", 20)
    monkeypatch.setattr(methods, "NAIVE_AT_ONCE", 7)
    n, rng = 83, np.random.default_rng(5)
    want, rows = {}, []
    for series in range(3):
        x = np.zeros(n, complex)
        for idx in [*range(0, n, 2), 4, n + 3, -1]:
            re, im = rng.normal(), rng.normal() if series else 0.0
            rows.append((series, idx, float(re), float(im)))
            x[idx % n] += re + 1j * im
        want[series] = x
    rows.append((0, 5, None, 1.0))
    points = spark.createDataFrame(rows, "series_id long, idx long, re double, im double")
    for sign, f in ((-1, np.fft.fft), (1, lambda x: np.fft.ifft(x) * n)):
        got = sorted(methods.dft_naive(points, n, sign).collect())
        assert [(r.series_id, r.idx) for r in got] == [(s, i) for s in range(3) for i in range(n)]
        np.testing.assert_allclose(np.array([r.re + 1j * r.im for r in got]).reshape(3, n), [f(want[s]) for s in range(3)], atol=1e-11)
    assert methods.dft_naive(points.where("false"), n).count() == 0


def test_comparison_of_large_values(spark, tmp_path):
    """The same spectrum within rounding, of values a million times as large."""
    events = spark.read.parquet("/root/testdata/sf0.01/events.parquet").withColumn("value", F.col("value") * 1e6)
    events.coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    got = catalog.queries()["compare_methods"](spark, str(tmp_path)).first()
    assert (got.points, got.unmatched, got.close) == (10_000, 0, True)
    x, n = signals.generated(spark, 100, "chirp"), 100
    off = x.withColumn("re", F.when(F.col("idx") == 7, F.col("re") + 1e-11).otherwise(F.col("re")))
    assert measures.compare(off, x).first().rel_l2 > 1e-14


def test_blocks_of_users_with_many_points(spark, tmp_path):
    """More points of a user than a frame holds, in files that overlap in time and in no order."""
    rows = spark.range(24_000).select((F.col("id") * 7919 % 24_000).alias("event_id"), F.col("id"))
    events = rows.select("event_id", F.timestamp_seconds(1_700_000_000 + F.col("event_id") * 60).cast("timestamp_ntz").alias("ts"), F.lit(1).cast("long").alias("user_id"), F.col("event_id").cast("double").alias("value"))
    events.repartition(3).write.parquet(str(tmp_path / "events.parquet"))
    got = {r.block: r.bin0 for r in catalog.queries()["stream_block_collector"](spark, str(tmp_path)).collect()}
    assert got == {b: sum(range(16 * b, 16 * b + 16)) for b in range(1500)}
