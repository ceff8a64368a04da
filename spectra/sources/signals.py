"""Tables to points, and generated signals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.store import materialize


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def signal_from_table(df: DataFrame, idx: Column, re: Column, im: Column | float = 0.0, series: Column | int = 0) -> DataFrame:
    im = im if isinstance(im, Column) else F.lit(float(im))
    series = series if isinstance(series, Column) else F.lit(series)
    return df.select(series.cast("long").alias("series_id"), idx.cast("long").alias("idx"), re.cast("double").alias("re"), im.cast("double").alias("im"))


def with_dense_index(df: DataFrame, order_cols: list[str], partitions: int | None = None) -> DataFrame:
    """Adds ``idx`` 0..N-1 in the given total order: a range exchange, then counts of the partitions added up.

    No window runs over all rows: a row's number within its partition is written with it, and the offset of a partition
    is the sum of the earlier counts. The numbered rows are written once, as a range exchange that ran again could cut
    its ranges elsewhere.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "8"))
    ranged = df.repartitionByRange(n, *order_cols).sortWithinPartitions(*order_cols).withColumn("_m", F.monotonically_increasing_id())
    local = materialize(ranged).withColumn("_p", F.shiftright("_m", 33))
    counts = local.groupBy("_p").count()
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_p", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_o"))
    return local.join(F.broadcast(offsets), "_p").withColumn("idx", F.col("_o") + F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))).drop("_p", "_o", "_m")


def validate_points(points: DataFrame, n: int, on_null: str = "error") -> DataFrame:
    """``points`` if each series has the indexes 0..n-1 once and finite values; an error else."""
    if on_null == "zero":
        points = points.withColumns({c: F.when(F.col(c).isNull() | F.isnan(c), 0.0).otherwise(F.col(c)) for c in ("re", "im")})
    bad = F.col("re").isNull() | F.col("im").isNull() | F.isnan("re") | F.isnan("im")
    wrong = points.groupBy("series_id").agg(F.count("*").alias("c"), F.countDistinct("idx").alias("d"), F.min("idx").alias("a"), F.max("idx").alias("z"), F.max(bad.cast("int")).alias("b")).where(f"c <> {n} or d <> {n} or a <> 0 or z <> {n - 1} or b = 1")
    if row := wrong.first():
        raise ValueError(f"series {row.series_id} isn't a vector of {n} points: {row.asDict()}")
    return points


def fit_length(points: DataFrame, n: int, mode: str = "pad") -> DataFrame:
    """Cut to the indexes below n and, for ``pad``, zeros where an index is missing."""
    cut = points.where(F.col("idx") < n)
    if mode == "truncate":
        return cut
    every = points.select("series_id").distinct().join(points.sparkSession.range(n).withColumnRenamed("id", "idx"))
    missing = every.join(cut.select("series_id", "idx"), ["series_id", "idx"], "left_anti")
    return cut.unionByName(missing.select("series_id", "idx", F.lit(0.0).alias("re"), F.lit(0.0).alias("im")))


def events_value(spark, sf_dir, n: int | None = None) -> DataFrame:
    out = signal_from_table(load_table(spark, sf_dir, "events", ["event_id", "value"]), F.col("event_id"), F.col("value"))
    return out if n is None else fit_length(out, n, "truncate")


LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"]


def lineitem_complex(spark, sf_dir, n: int | None = None) -> DataFrame:
    lines = with_dense_index(load_table(spark, sf_dir, "lineitem", [*LINE_ORDER, "l_discount"]), LINE_ORDER)
    out = signal_from_table(lines, F.col("idx"), F.col("l_quantity"), F.round(F.col("l_discount") * 100))
    return out if n is None else fit_length(out, n, "truncate")


def integer_matrix(spark, sf_dir, n: int) -> DataFrame:
    lines = with_dense_index(load_table(spark, sf_dir, "lineitem", LINE_ORDER), LINE_ORDER)
    return fit_length(signal_from_table(lines, F.col("idx"), F.col("l_partkey")), n, "truncate")


def stack_measures(df: DataFrame, cols: list[str], order_cols: list[str]) -> DataFrame:
    """Several measures one after the other as one long vector."""
    dense = with_dense_index(df, order_cols)
    n = dense.count()
    long = dense.select("idx", *[F.col(c).cast("double") for c in cols]).unpivot("idx", cols, "measure", "re")
    which = F.array_position(F.array(*[F.lit(c) for c in cols]), F.col("measure")) - 1
    return signal_from_table(long, F.col("idx") + which * n, F.col("re"))


def embeddings_rows(spark, sf_dir) -> DataFrame:
    v = F.col("embedding").cast("array<double>")
    return load_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select(F.lit(0).cast("long").alias("series_id"), F.col("vec_id").alias("row"), v.alias("re"), F.transform(v, lambda x: F.lit(0.0)).alias("im"))


def events_by_user(spark, sf_dir) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    return signal_from_table(load_table(spark, sf_dir, "events", ["user_id", "event_id", "value"]).withColumn("i", F.row_number().over(w) - 1), F.col("i"), F.col("value"), 0.0, F.col("user_id"))


def json_signal(spark, sf_dir) -> DataFrame:
    return signal_from_table(load_table(spark, sf_dir, "events", ["event_id", "props"]), F.col("event_id"), F.get_json_object("props", "$.k"))


def text_signal(docs: DataFrame, id_col: str, text_col: str, n: int | None = None) -> DataFrame:
    """One point for each code point of the whole text; an empty or null text has none.

    With ``n``, of the first n characters of each text that has as many.
    """
    if n is None:
        rows, text = docs.where(F.length(text_col) > 0), F.col(text_col)
    else:
        rows, text = docs.where(F.length(text_col) >= n), F.substring(text_col, 1, n)
    long = rows.select(F.col(id_col).alias("s"), F.posexplode(F.split(text, "")).alias("i", "ch"))
    return signal_from_table(long, F.col("i"), F.ascii("ch"), 0.0, F.col("s"))


def daily_series(spark, sf_dir, start: str = "1995-01-01") -> DataFrame:
    """Order totals a day, with zeros on days without orders."""
    days = load_table(spark, sf_dir, "orders", ["o_orderdate", "o_totalprice"]).select(F.datediff("o_orderdate", F.lit(start)).cast("long").alias("d"), "o_totalprice").where("d >= 0").groupBy("d").agg(F.round(F.sum("o_totalprice"), 2).alias("v"))
    last = days.agg(F.max("d").alias("z"))
    every = last.select(F.explode(F.sequence(F.lit(0).cast("long"), "z")).alias("d"))
    return signal_from_table(every.join(days, "d", "left"), F.col("d"), F.coalesce("v", F.lit(0.0)))


def generated(spark: SparkSession, n: int, kind: str, at: int = 0) -> DataFrame:
    """impulse at a place, constant, tone of a frequency, chirp, or alternating signs."""
    t = F.col("id")
    angle = {"tone": F.pmod(t * at, F.lit(n)) / n * 2, "chirp": F.pmod(t * t, F.lit(2 * n)) / n}.get(kind)
    if angle is not None:
        re, im = F.cos(angle * F.pi()), F.sin(angle * F.pi())
    else:
        re = {"impulse": F.when(t == at, 1.0).otherwise(0.0), "constant": F.lit(1.0), "alternating": F.when(t % 2 == 0, 1.0).otherwise(-1.0)}[kind]
        im = F.lit(0.0)
    return signal_from_table(spark.range(n), t, re, im)
