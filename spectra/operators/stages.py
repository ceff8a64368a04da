"""The two grouped stages that all block methods share.

Stage one takes points, gathers ``io_rows`` rows of the n1 x n2 matrix (row = index mod n1) in one group, transforms
them, turns their phases and cuts them into tiles. Stage two gathers the tiles of ``io_rows`` columns, transforms along
the other axis and gives points at ``column + n2 * place``. Between them lies one exchange, which is the transposition;
each record in it is a tile, not a point.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels, roots
from ..plans.planner import TransformPlan
from ..schemas import POINTS, TILES

_TILE = pa.schema([("series_id", pa.int64()), ("tile_row", pa.int64()), ("tile_col", pa.int64()), ("rows", pa.int32()), ("cols", pa.int32()), ("re", pa.list_(pa.float64())), ("im", pa.list_(pa.float64()))])
_POINT = pa.schema([("series_id", pa.int64()), ("idx", pa.int64()), ("re", pa.float64()), ("im", pa.float64())])
#: Groups that one stage spreads over at most.
MAX_PARTITIONS = 1 << 16


def place(df: DataFrame, batch: str, batches: int, series: str = "series_id") -> DataFrame:
    """Batch q of a series to a partition of its own: ids are dense, so they are used as they are, not hashed."""
    parts = min(max(batches, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "8"))), MAX_PARTITIONS)
    at = F.pmod(F.col(batch) + F.col(series) * 31, F.lit(parts)).cast("int")
    return df.withColumn("part", at).repartitionById(parts, "part")


def _matrix(t: pa.Table, row0: int, rows: int, cols: int, row: str, col: str) -> tuple[np.ndarray, np.ndarray]:
    j, k = t.column(row).to_numpy() - row0, t.column(col).to_numpy()
    if len(j) != rows * cols:
        raise ValueError(f"rows {row0} to {row0 + rows - 1} have {len(j)} points where {rows * cols} are needed: indexes must be 0..n-1, each once")
    re, im = np.full((rows, cols), np.nan), np.full((rows, cols), np.nan)
    at = j * cols + k
    if np.bincount(at, minlength=rows * cols).max() > 1:
        raise ValueError("an index occurs twice")
    re.ravel()[at], im.ravel()[at] = t.column("re").to_numpy(), t.column("im").to_numpy()
    return re, im


def _lists(x: np.ndarray, width: int) -> pa.ListArray:
    """Tiles of ``width`` columns of a (rows, cols) array, row by row each; a narrower one at the end."""
    rows, cols = x.shape
    whole = cols // width
    flat = x[:, : whole * width].reshape(rows, whole, width).transpose(1, 0, 2).ravel()
    ends = np.arange(whole + 1) * rows * width
    if cols % width:
        flat, ends = np.concatenate([flat, x[:, whole * width :].ravel()]), np.append(ends, rows * cols)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat))


def tile_rows(series: int, re: np.ndarray, im: np.ndarray, tile_row: int, width: int) -> pa.Table:
    """Tiles of a batch of rows, each ``width`` columns wide."""
    rows, cols = re.shape
    at = np.arange(0, cols, width)
    numbers = (np.full(len(at), series), np.full(len(at), tile_row), np.arange(len(at)), np.full(len(at), rows), np.minimum(width, cols - at))
    return pa.Table.from_arrays([*(pa.array(v, f.type) for v, f in zip(numbers, _TILE, strict=False)), _lists(re, width), _lists(im, width)], schema=_TILE)


def row_batch_stage(points: DataFrame, plan: TransformPlan, twiddle: bool = True, do_transform: bool = True) -> DataFrame:
    """Points to tiles (row batch, column batch), transformed along the rows and, if asked, with phases turned."""
    n1, n2, b = plan.n1, plan.n2, plan.io_rows
    table = roots.scheme(plan.roots, n1, n2, plan.sign) if twiddle else None
    sent = points.sparkSession.sparkContext.broadcast(table)

    def run(key, t):
        series, q = key[1].as_py(), key[2].as_py()
        rows = min(b, n1 - q * b)
        re, im = _matrix(t, q * b, rows, n2, "j", "k")
        if do_transform:
            re, im = kernels.transform(re, im, plan.sign, plan.kernel, plan.vec_rows)
        if twiddle:
            c, s = sent.value.rows(np.arange(q * b, q * b + rows))
            re, im = re * c - im * s, re * s + im * c
        return tile_rows(series, re, im, q, b)

    cells = points.select("series_id", (F.col("idx") % n1).alias("j"), F.expr(f"idx div {n1}").alias("k"), "re", "im").withColumn("q", F.expr(f"j div {b}"))
    return place(cells, "q", -(-n1 // b)).groupBy("part", "series_id", "q").applyInArrow(run, TILES)


def twiddle_stage(tiles: DataFrame, plan: TransformPlan) -> DataFrame:
    """The phase step as a sweep of its own over the tiles."""
    sent = tiles.sparkSession.sparkContext.broadcast(roots.scheme(plan.roots, plan.n1, plan.n2, plan.sign))

    def run(iterator):
        for batch in iterator:
            out = []
            places = (batch.column(c).to_pylist() for c in ("tile_row", "tile_col", "rows", "cols"))
            for p, q, rows, cols, re, im in zip(*places, batch.column("re"), batch.column("im"), strict=True):
                c, s = sent.value.rows(np.arange(p * plan.io_rows, p * plan.io_rows + rows))
                c, s = (v[:, q * plan.io_rows : q * plan.io_rows + cols] for v in (c, s))
                re, im = (v.values.to_numpy(zero_copy_only=False).reshape(rows, cols) for v in (re, im))
                out.append(((re * c - im * s).ravel(), (re * s + im * c).ravel()))
            ends = pa.array(np.cumsum([0, *(len(x) for x, _ in out)]), pa.int32())
            lists = [pa.ListArray.from_arrays(ends, pa.array(np.concatenate([x[i] for x in out]))) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], *lists], schema=_TILE)

    return tiles.mapInArrow(run, TILES)


def gather_tiles(t: pa.Table, lines: int, length: int, b: int, transposed: bool) -> tuple[np.ndarray, np.ndarray]:
    """(lines, length) from tiles; ``transposed``: the lines are the tiles' columns."""
    re, im = np.empty((lines, length)), np.empty((lines, length))
    place, rows, cols = (t.column(c).to_numpy() for c in ("tile_row" if transposed else "tile_col", "rows", "cols"))
    if int((rows * cols).sum()) != lines * length or len(np.unique(place)) != len(place):
        raise ValueError("tiles are missing or repeated")
    width = rows if transposed else cols
    same = width == b
    for whole, name in ((re, "re"), (im, "im")):
        flat = np.concatenate([c.flatten().to_numpy() for c in t.column(name).chunks])
        ends = np.cumsum(rows * cols)
        if same.all():  # all tiles alike: one reshape
            tiles = flat.reshape(len(place), *((b, lines) if transposed else (lines, b)))
            whole.reshape(lines, -1, b)[:, place] = tiles.transpose(2, 0, 1) if transposed else tiles.transpose(1, 0, 2)
        else:
            for q, n, m, z in zip(place.tolist(), rows.tolist(), cols.tolist(), ends.tolist(), strict=True):
                x = flat[z - n * m : z].reshape(n, m)
                x = x.T if transposed else x
                whole[:, q * b : q * b + x.shape[1]] = x
    return re, im


def column_batch_stage(tiles: DataFrame, plan: TransformPlan, transposed: bool = True, to_points: bool = True) -> DataFrame:
    """Tiles to points: transforms of length n1 for each column c, written to c + n2 * d.

    ``transposed=False`` takes tiles that a transposition has already turned (tile row = batch of c).
    """
    n1, n2, b = plan.n1, plan.n2, plan.io_rows
    by, scale = ("tile_col" if transposed else "tile_row"), 1.0 / plan.n if plan.scale else 1.0

    def run(key, t):
        series, p = key[1].as_py(), key[2].as_py()
        lines = min(b, n2 - p * b)
        re, im = kernels.transform(*gather_tiles(t, lines, n1, b, transposed), plan.sign, plan.kernel, plan.vec_rows)
        if scale != 1.0:
            re, im = re * scale, im * scale
        if not to_points:
            return tile_rows(series, re, im, p, b)
        idx = (np.arange(p * b, p * b + lines)[:, None] + n2 * np.arange(n1)[None]).ravel()
        return pa.Table.from_arrays([pa.array(np.full(len(idx), series)), pa.array(idx), pa.array(re.ravel()), pa.array(im.ravel())], schema=_POINT)

    return place(tiles, by, -(-n2 // b)).groupBy("part", "series_id", by).applyInArrow(run, POINTS if to_points else TILES)


def order_physical(points: DataFrame, partitions: int | None = None, n: int | None = None) -> DataFrame:
    """Partitioned by ranges of the index and sorted: one more exchange.

    With the length ``n`` the ranges are known, and nothing is sampled (a sample would run the plan a second time); several
    series are then each in order over the partitions. Without it, series follow each other.
    """
    if n:
        parts = partitions or int(points.sparkSession.conf.get("spark.sql.shuffle.partitions", "8"))
        parts = max(1, min(parts, n))
        at = points.withColumn("part", F.expr(f"cast(idx div {-(-n // parts)} as int)")).repartitionById(parts, "part")
        return at.sortWithinPartitions("series_id", "idx").drop("part")
    keys = ("series_id", "idx")
    out = points.repartitionByRange(partitions, *keys) if partitions else points.repartitionByRange(*keys)
    return out.sortWithinPartitions(*keys)


def assert_ordered(points: DataFrame) -> DataFrame:
    """``points`` if each partition is sorted by index and the partitions follow each other; an error else."""
    at = points.select("series_id", "idx").withColumns({"p": F.spark_partition_id(), "m": F.monotonically_increasing_id()})
    ends = at.groupBy("p").agg(F.min(F.struct("series_id", "idx")).alias("a"), F.max(F.struct("series_id", "idx")).alias("z"), F.min(F.struct("m", "series_id", "idx")).alias("first"), F.max(F.struct("m", "series_id", "idx")).alias("last")).orderBy("p").collect()
    inside = all((r.first.series_id, r.first.idx) == tuple(r.a) and (r.last.series_id, r.last.idx) == tuple(r.z) for r in ends)
    if not inside or any(tuple(x.z) >= tuple(y.a) for x, y in zip(ends, ends[1:], strict=False)):
        raise ValueError("points are not in physical order")
    return points
