"""Streaming: windowed, sliding and session spectra, and a collector of blocks of points. The events table is replayed."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import kernels
from ..operators.methods import batch_fft
from ..operators.store import shared_dir


def stream_events(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = 1) -> DataFrame:
    """The events table as a stream, with ``ts`` as a timestamp; all files in one trigger for None."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    name = path.rsplit("/", 1)[1]
    files = spark.readStream.schema(schema)
    if files_per_trigger is not None:
        files = files.option("maxFilesPerTrigger", files_per_trigger)
    found = files.option("pathGlobFilter", name).parquet(sf_dir) if not _is_dir(spark, path) else files.parquet(path)
    return found.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_dir(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def _rows(grouped) -> DataFrame:
    packed = grouped.agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "value"))).alias("c"))
    return packed.withColumns({"re": F.col("c.value"), "im": F.transform("c", lambda x: F.lit(0.0))})


def windowed_spectrum(stream: DataFrame, size: str = "1 hour", delay: str = "0 seconds") -> DataFrame:
    """One row a closed window: its start and the transform of its values in time order."""
    rows = _rows(stream.withWatermark("ts", delay).groupBy(F.window("ts", size).alias("w")))
    rows = rows.select(F.lit(0).cast("long").alias("series_id"), F.unix_micros("w.start").alias("row"), "re", "im")
    return batch_fft(rows).withColumnRenamed("row", "window_start")


def sliding_spectrum(stream: DataFrame, size: str, hop: str, delay: str = "0 seconds") -> DataFrame:
    """Short-time transform: windows of ``size`` every ``hop``."""
    rows = _rows(stream.withWatermark("ts", delay).groupBy(F.window("ts", size, hop).alias("w")))
    rows = rows.select(F.lit(0).cast("long").alias("series_id"), F.unix_micros("w.start").alias("row"), "re", "im")
    return batch_fft(rows).withColumnRenamed("row", "window_start")


def session_spectrum(stream: DataFrame, gap: str = "1 hour", delay: str = "0 seconds") -> DataFrame:
    """One transform a user and session."""
    rows = _rows(stream.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap).alias("w")))
    rows = rows.select(F.col("user_id").alias("series_id"), F.unix_micros("w.start").alias("row"), "re", "im")
    return batch_fft(rows).withColumnRenamed("row", "session_start")


def with_late_policy(stream: DataFrame, delay: str) -> DataFrame:
    """Repeats of an event within the delay are dropped; later ones than that are late."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def block_collector(stream: DataFrame, length: int) -> DataFrame:
    """A transform each time ``length`` points of a user have come; the state is at most that many points a user.

    Points of a trigger are taken in order of time, whatever the frames they come in; those of later triggers follow.
    """

    def run(key, frames, state: GroupState):
        block, held = state.get if state.exists else (0, [])
        held = list(held)
        out = []
        held += pd.concat(list(frames)).sort_values(["ts", "event_id"])["value"].tolist()
        full = len(held) // length
        if full:
            re, im = kernels.transform(np.array(held[: full * length], float).reshape(full, length), np.zeros((full, length)))
            out = [(key[0], block + i, x, y) for i, (x, y) in enumerate(zip(re.tolist(), im.tolist(), strict=True))]
            block, held = block + full, held[full * length :]
        state.update((block, held))
        yield pd.DataFrame(out, columns=["series_id", "block", "re", "im"])

    return stream.groupBy("user_id").applyInPandasWithState(run, "series_id long, block long, re array<double>, im array<double>", "block long, held array<double>", "append", GroupStateTimeout.NoTimeout)


def tracked_bins(stream: DataFrame, bins: list[int], length: int) -> DataFrame:
    """Some bins of each user's last ``length`` points, updated point by point from the value that leaves and enters."""

    def run(key, frames, state: GroupState):
        held, re, im = state.get if state.exists else ([0.0] * length, [0.0] * len(bins), [0.0] * len(bins))
        held, z = list(held), np.array(re) + 1j * np.array(im)
        turn = np.exp(2j * np.pi * np.array(bins) / length)
        for value in pd.concat(list(frames)).sort_values(["ts", "event_id"])["value"]:
            z = (z + value - held.pop(0)) * turn
            held.append(float(value))
        state.update((held, z.real.tolist(), z.imag.tolist()))
        yield pd.DataFrame({"series_id": [key[0]] * len(bins), "bin": bins, "re": z.real, "im": z.imag})

    return stream.groupBy("user_id").applyInPandasWithState(run, "series_id long, bin long, re double, im double", "held array<double>, re array<double>, im array<double>", "update", GroupStateTimeout.NoTimeout)


def run_to_parquet(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that is available now, through the Parquet sink, read back."""
    spark = stream.sparkSession
    path = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    query = stream.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def for_each_batch(stream: DataFrame, method, target: str):
    """Each micro-batch through a batch method, appended under ``target``."""

    def put(batch: DataFrame, number: int) -> None:
        method(batch).withColumn("batch", F.lit(number)).write.mode("append").parquet(target)

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{target}-state").trigger(availableNow=True).start()


def join_static(stream: DataFrame, table: DataFrame, on: str) -> DataFrame:
    return stream.join(table, on)


def join_streams(a: DataFrame, b: DataFrame, on: str, a_ts: str, b_ts: str, seconds: int, delay: str = "1 hour") -> DataFrame:
    """Two streams on a key within an interval of time."""
    a, b = a.withWatermark(a_ts, delay).alias("a"), b.withWatermark(b_ts, delay).alias("b")
    return a.join(b, F.expr(f"a.{on} = b.{on} and b.{b_ts} between a.{a_ts} - interval {seconds} seconds and a.{a_ts} + interval {seconds} seconds"))


def closed_window_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(window_start, n, bin0) of the windows that the watermark has closed."""
    done = run_to_parquet(windowed_spectrum(stream_events(spark, sf_dir)))
    return done.select("window_start", F.size("re").cast("long").alias("n"), (F.round(F.element_at("re", 1), 4) + 0.0).alias("bin0"))


def closed_sliding_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same of windows of two hours every hour."""
    done = run_to_parquet(sliding_spectrum(stream_events(spark, sf_dir), "2 hours", "1 hour"))
    return done.select("window_start", F.size("re").cast("long").alias("n"), (F.round(F.element_at("re", 1), 4) + 0.0).alias("bin0"))


def closed_session_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same of users' sessions, which end after six hours without an event."""
    done = run_to_parquet(session_spectrum(stream_events(spark, sf_dir), "6 hours"))
    return done.select("series_id", "session_start", F.size("re").cast("long").alias("n"), (F.round(F.element_at("re", 1), 4) + 0.0).alias("bin0"))


def once_each(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream sent twice, without the repeats."""
    twice = stream_events(spark, sf_dir).unionAll(stream_events(spark, sf_dir))
    return run_to_parquet(with_late_policy(twice, "1 hour")).select("event_id", F.round("value", 6).alias("value"))


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream and table."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    return run_to_parquet(join_static(stream_events(spark, sf_dir), customers, "user_id")).select("event_id", "c_nationkey")


def near_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams: events of a user at most an hour apart."""
    a = stream_events(spark, sf_dir).select("user_id", "event_id", "ts")
    b = stream_events(spark, sf_dir).select("user_id", F.col("event_id").alias("other_id"), F.col("ts").alias("other_ts"))
    met = join_streams(a, b, "user_id", "ts", "other_ts", 3600)
    return run_to_parquet(met.select("event_id", "other_id"))


def collected_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    # one trigger, as files need not follow each other in time
    done = run_to_parquet(block_collector(stream_events(spark, sf_dir, None), 16))
    return done.select("series_id", "block", (F.round(F.element_at("re", 1), 4) + 0.0).alias("bin0"))
