"""Transpositions of stored matrices: of tiles, of points, by digit permutations, and of columns in cycles."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import memory
from ..plans.digits import DigitStage, legal
from ..schemas import BLOCKS, TILES
from . import stages, two_pass
from .store import materialize


def tiles_of(points: DataFrame, n1: int, n2: int, b: int) -> DataFrame:
    """Points of a matrix stored by columns (element (j, k) at j + n1 * k) to b x b tiles, by one exchange."""

    def run(key, t):
        series, p, q = (k.as_py() for k in key)
        rows, cols = min(b, n1 - p * b), min(b, n2 - q * b)
        at = (t.column("j").to_numpy() - p * b) * cols + t.column("k").to_numpy() - q * b
        if len(at) != rows * cols:
            raise ValueError("indexes must be 0..n-1, each once")
        parts = []
        for name in ("re", "im"):
            x = np.empty(rows * cols)
            x[at] = t.column(name).to_numpy()
            parts.append([x])
        return pa.Table.from_arrays([pa.array(v, f.type) for v, f in zip(([series], [p], [q], [rows], [cols], *parts), stages._TILE, strict=True)], schema=stages._TILE)

    cells = points.select("series_id", (F.col("idx") % n1).alias("j"), F.expr(f"idx div {n1}").alias("k"), "re", "im")
    cells = cells.withColumns({"tile_row": F.expr(f"j div {b}"), "tile_col": F.expr(f"k div {b}")})
    return cells.groupBy("series_id", "tile_row", "tile_col").applyInArrow(run, TILES)


def points_from_tiles(tiles: DataFrame, n1: int, b: int) -> DataFrame:
    """Tiles of an n1-row matrix back to points stored by columns; no exchange."""
    cells = tiles.select("series_id", "tile_row", "tile_col", "cols", F.posexplode(F.arrays_zip("re", "im")).alias("at", "c"))
    j, k = F.col("tile_row") * b + F.expr("at div cols"), F.col("tile_col") * b + F.col("at") % F.col("cols")
    return cells.select("series_id", (j + F.lit(n1) * k).cast("long").alias("idx"), F.col("c.re").alias("re"), F.col("c.im").alias("im"))


def _turn(x: Column, rows: str, cols: str) -> Column:
    """Payload of a tile, transposed."""
    return F.expr(f"transform(sequence(0, rows * cols - 1), i -> element_at({x}, cast((i % rows) * cols + i div rows as int) + 1))")


def _turned(t, name: str, how: str = "diagonal") -> pa.ListArray:
    """Payloads of tiles, each transposed, as one list column."""
    fn = {"naive": memory.naive, "diagonal": memory.diagonal}[how]
    out, rows, cols = [], t.column("rows").to_pylist(), t.column("cols").to_pylist()
    for x, r, c in zip(t.column(name), rows, cols, strict=True):
        block = x.values.to_numpy(zero_copy_only=False).reshape(r, c)
        out.append((fn(block) if r == c else memory.naive(block)).ravel())
    ends = np.cumsum([0, *map(len, out)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(out) if out else np.empty(0)))


def turn_payload(tiles: DataFrame, how: str = "diagonal") -> DataFrame:
    """Each tile transposed where it is and addressed by the swapped coordinates. Narrow: no exchange."""

    def run(iterator):
        for batch in iterator:
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("series_id", "tile_col", "tile_row", "cols", "rows")] + [_turned(batch, c, how) for c in ("re", "im")], schema=stages._TILE)

    return tiles.mapInArrow(run, TILES)


def turn_expressions(tiles: DataFrame) -> DataFrame:
    """The same in the engine's own expressions."""
    return tiles.select("series_id", F.col("tile_col").alias("tile_row"), F.col("tile_row").alias("tile_col"), F.col("cols").alias("rows"), F.col("rows").alias("cols"), _turn("re", "rows", "cols").alias("re"), _turn("im", "rows", "cols").alias("im"))


def square(tiles: DataFrame, how: str = "diagonal") -> DataFrame:
    """A square matrix of tiles in one sweep: tile (p, q), turned, becomes tile (q, p)."""
    return turn_payload(tiles, how)


def square_pairs(tiles: DataFrame) -> DataFrame:
    """The same as an exchange of opposing pairs: both are fetched, turned, and written to each other's place.

    A task holds one pair at a time, or one tile of the diagonal.
    """

    def run(key, t):
        p, q = t.column("tile_row").to_numpy(), t.column("tile_col").to_numpy()
        if len(p) > 2 or len(p) == 2 and (p[0] != q[1] or q[0] != p[1]):
            raise ValueError("tiles must be there once each")
        return pa.Table.from_arrays([t.column("series_id"), pa.array(q), pa.array(p), t.column("cols"), t.column("rows"), _turned(t, "re"), _turned(t, "im")], schema=stages._TILE)

    pairs = tiles.withColumns({"low": F.least("tile_row", "tile_col"), "high": F.greatest("tile_row", "tile_col")})
    return pairs.groupBy("series_id", "low", "high").applyInArrow(run, TILES)


def cycle_table(spark: SparkSession, n_cols: int, half: int) -> DataFrame:
    """(cycle_id, step, src, dst) of the column moves."""
    rows = [(c, s, src, dst) for c, moves in enumerate(memory.deinterleave_cycles(n_cols, half)) for s, (src, dst) in enumerate(moves)]
    return spark.createDataFrame(rows, "cycle_id long, step int, src long, dst long")


def deinterleaved(col: Column, half: int) -> Column:
    """Where a column goes: even ones to the front, odd ones behind. No table is needed."""
    return F.shiftright(col, 1) + (col % 2) * half


#: Rows of a cycle table that may be sent to every task.
MAX_COLUMNS = 1 << 20


def _along_cycles(stored: DataFrame, half: int) -> DataFrame:
    """Columns of tiles moved along the cycles of their permutation; a task holds one cycle of one row of tiles.

    Each move fills the hole that the one before has left; the first column is held meanwhile.
    """
    if 2 * half > MAX_COLUMNS:
        raise ValueError("too many columns for a table of their cycles; move them in row batches")
    cycles = memory.deinterleave_cycles(2 * half, half)
    table = cycle_table(stored.sparkSession, 2 * half, half).select("cycle_id", F.col("src").alias("stored"))

    def run(key, t):
        number = key[2].as_py()
        place = {c: i for i, c in enumerate(t.column("stored").to_pylist())}
        if number < 0:
            dst = t.column("stored").to_pylist()
        else:
            moves = cycles[number]
            if sorted(place) != sorted(src for src, _ in moves):
                raise ValueError("columns are missing or repeated")
            hole = moves[0][1]  # its own column is held, the rest follow
            held, dst = place[hole], [0] * len(place)
            for src, to in moves[:-1]:
                dst[place[src]] = to
            dst[held] = moves[-1][1]
        return t.set_column(t.schema.get_field_index("stored"), "tile_col", pa.array(dst, pa.int64())).select(stages._TILE.names)

    at = stored.join(F.broadcast(table), "stored", "left").withColumn("cycle_id", F.coalesce("cycle_id", F.lit(-1).cast("long")))
    return at.groupBy("series_id", "tile_row", "cycle_id").applyInArrow(run, TILES)


def _by_row_batches(stored: DataFrame, half: int) -> DataFrame:
    """A batch of b rows at a time in a buffer of b * n1 cells, in which the columns of tiles are put apart."""

    def run(key, t):
        order = np.argsort(t.column("stored").to_numpy())
        if not np.array_equal(t.column("stored").to_numpy()[order], np.arange(2 * half)):
            raise ValueError("columns are missing or repeated")
        rows, cols = t.column("rows")[0].as_py(), t.column("cols")[0].as_py()
        out = []
        for name in ("re", "im"):
            whole = np.stack([t.column(name)[i].values.to_numpy(zero_copy_only=False).reshape(rows, cols) for i in order.tolist()], 1)  # rows, columns of tiles, cells
            out.append(np.concatenate([whole[:, 0::2], whole[:, 1::2]], 1).reshape(rows, -1))
        return stages.tile_rows(key[0].as_py(), *out, key[1].as_py(), cols)

    return stored.groupBy("series_id", "tile_row").applyInArrow(run, TILES)


def two_to_one(tiles: DataFrame, half_tiles: int, b: int, deinterleave: str = "cycles", store: str = "parquet") -> DataFrame:
    """A matrix twice as tall as wide, in two sweeps: two squares turned in place, then columns put apart.

    After the first sweep, storage holds the columns of both squares alternately. ``cycles`` moves columns along the
    cycles of that permutation, ``row_batches`` puts them apart b rows at a time. Both give tiles of the transposed matrix.
    """
    squares = tiles.withColumn("square", F.expr(f"tile_row div {half_tiles}")).withColumn("tile_row", F.col("tile_row") % half_tiles)
    turned = turn_payload(squares.select("series_id", (F.col("square") * half_tiles + F.col("tile_row")).alias("tile_row"), "tile_col", "rows", "cols", "re", "im"))
    # storage position of (square s, column block q) among 2 * half blocks of columns: alternating 2 q + s
    stored = turned.select("series_id", "tile_row", (2 * (F.col("tile_col") % half_tiles) + F.expr(f"tile_col div {half_tiles}")).alias("stored"), "rows", "cols", "re", "im")
    return {"cycles": _along_cycles, "row_batches": _by_row_batches}[deinterleave](materialize(stored, store), half_tiles)


def digit_permute(idx: Column, perm: tuple[int, ...]) -> Column:
    """Column of the address of an index in a digit state."""
    out = F.lit(0).cast("long")
    for p, d in enumerate(perm):
        out = out + F.shiftleft(F.shiftright(idx, d).bitwiseAND(F.lit(1)).cast("long"), p)
    return out


def _moved(before: tuple[int, ...], after: tuple[int, ...]) -> tuple[int, ...]:
    return tuple(before.index(d) for d in after)


def _digits_moved(values: np.ndarray, perm: tuple[int, ...]) -> np.ndarray:
    out = np.zeros_like(values)
    for p, d in enumerate(perm):
        out |= (values >> d & 1) << p
    return out


def apply_digits(points: DataFrame, plan: list[DigitStage], lg_block: int, lg_buffer: int, store: str | None = "parquet") -> DataFrame:
    """The plan's passes over stored blocks: one exchange and one store a pass. ``store=None`` leaves out the stores.

    A pass fetches whole blocks into buffers of ``2**lg_buffer`` cells, permutes the cells of each buffer, and stores whole
    blocks. A task holds one buffer and its permuted copy; steps that would break a block or leave a buffer are refused.
    """
    if not legal(plan, lg_block, lg_buffer):
        raise ValueError("a step of the plan moves less than a block or more than a buffer")
    size = min(lg_buffer, len(plan[0].perm))
    each, cells = 1 << size - lg_block, 1 << size

    def one_pass(blocks: DataFrame, before, fetched, turned, after) -> DataFrame:
        fetch, inside, back = _moved(before, fetched), _moved(fetched, turned), _moved(turned, after)

        def run(key, t):
            number = key[2].as_py()
            slot = t.column("slot").to_numpy()
            if len(slot) != each or len(np.unique(slot)) != each:
                raise ValueError("blocks are missing or repeated")
            target = _digits_moved(np.arange(cells) + (number << size), inside) - (number << size)
            place = _digits_moved((np.arange(each) + number * each) << lg_block, back) >> lg_block
            out = []
            for name in ("re", "im"):
                buffer, moved = np.empty((each, 1 << lg_block)), np.empty(cells)
                low = 0
                for chunk in t.column(name).chunks:
                    buffer[slot[low : low + len(chunk)]] = chunk.flatten().to_numpy().reshape(-1, 1 << lg_block)
                    low += len(chunk)
                moved[target] = buffer.ravel()
                out.append(moved.reshape(each, -1))
            return two_pass._blocks(key[1].as_py(), place, *out)

        at = F.shiftright(digit_permute(F.shiftleft("block", lg_block), fetch), lg_block)
        rows = blocks.select("series_id", at.alias("at"), "re", "im").select("series_id", F.shiftright("at", size - lg_block).alias("buffer"), F.col("at").bitwiseAND(F.lit(each - 1)).alias("slot"), "re", "im")
        return stages.place(rows, "buffer", 1).groupBy("part", "series_id", "buffer").applyInArrow(run, BLOCKS)

    blocks = two_pass.to_blocks(points, 1 << lg_block)
    for i in range(0, len(plan) - 1, 3):
        blocks = one_pass(blocks, *(plan[i + k].perm for k in range(4)))
        if store and i + 4 < len(plan):
            blocks = materialize(blocks, store)
    cells_of = blocks.select("series_id", "block", F.posexplode(F.arrays_zip("re", "im")).alias("o", "c"))
    return cells_of.select("series_id", (F.col("block") * (1 << lg_block) + F.col("o")).alias("idx"), F.col("c.re").alias("re"), F.col("c.im").alias("im"))


def virtual_transpose(points: DataFrame, plan: list[DigitStage]) -> DataFrame:
    """Nothing moves: the address of the transposed order is one more column."""
    return points.withColumn("address", digit_permute(F.col("idx"), plan[-1].perm))


def stage_addresses(points: DataFrame, plan: list[DigitStage], keep: list[str] | None = None) -> DataFrame:
    """(idx, stage, address) of every stage, and the columns to keep."""
    out = None
    for s in plan:
        part = points.select("idx", F.lit(s.stage).alias("stage"), digit_permute(F.col("idx"), s.perm).alias("address"), *(keep or []))
        out = part if out is None else out.unionByName(part)
    return out


def diagonal_keys(points: DataFrame, n: int) -> DataFrame:
    """Square transposition of points by opposite diagonals: (i, j) on diagonal j - i swaps with -(j - i)."""
    i, j = F.col("idx") % n, F.expr(f"idx div {n}")
    d = F.pmod(j - i, F.lit(n))
    i2 = F.pmod(i + d, F.lit(n))
    return points.withColumn("idx", (i2 + F.lit(n) * F.pmod(i2 - d, F.lit(n))).cast("long"))


def naive_points(points: DataFrame, n1: int, n2: int) -> DataFrame:
    """(j, k) at j + n1 k goes to k + n2 j."""
    return points.withColumn("idx", F.expr(f"idx div {n1}") + F.lit(n2) * (F.col("idx") % n1))
