import numpy as np
from pyspark.sql import functions as F

from spectra.functions import kernels
from spectra.streaming import windows

SF = "/root/testdata/sf0.001"


def test_sliding_windows_hold_each_event_twice(spark):
    stream = windows.sliding_spectrum(windows.stream_events(spark, SF), "2 hours", "1 hour")
    done = windows.run_to_parquet(stream)
    n = done.agg(F.sum(F.size("re"))).first()[0]
    assert 1.7 * 1000 <= n <= 2 * 1000


def test_sessions(spark):
    done = windows.run_to_parquet(windows.session_spectrum(windows.stream_events(spark, SF), "12 hours"))
    assert done.count() > 0 and done.where("size(re) = 0").count() == 0


def test_tracked_bins_follow_the_last_points(spark):
    stream = windows.tracked_bins(windows.stream_events(spark, SF), [0, 3], 8)
    query = stream.writeStream.outputMode("update").format("memory").queryName("tracked").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {(r.series_id, r.bin): r.re + 1j * r.im for r in spark.table("tracked").collect()}
    events = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts", "event_id").collect()
    for user in {r.user_id for r in events}:
        last = np.array([[r.value for r in events if r.user_id == user][-8:]])
        if last.shape[1] == 8:
            re, im = kernels.transform(last, np.zeros((1, 8)))
            assert abs(got[user, 3] - (re[0, 3] + 1j * im[0, 3])) < 1e-6


def test_for_each_batch(spark, tmp_path):
    from spectra.operators import methods

    stream = windows.stream_events(spark, SF).select(F.lit(0).cast("long").alias("series_id"), F.col("event_id").alias("idx"), F.col("value").alias("re"), F.lit(0.0).alias("im"))
    windows.for_each_batch(stream, lambda b: methods.two_pass(b, 1000), str(tmp_path / "out")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1000
