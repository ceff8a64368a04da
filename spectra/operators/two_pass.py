"""The transform in two passes over stored blocks.

Storage is a table of blocks: ``b`` consecutive cells of a vector under a block number. The vector is an n1 x n2 matrix by
columns, so b of its rows are n2 blocks at a constant skip of n1 / b.

The first pass fetches b rows into one buffer, where they lie as n2 blocks of b, transposes it in place to b rows of n2,
transforms and rotates a few rows at a time, and stores the buffer as n2 blocks: one after the other on a scratch set
(``dataset``), or where they came from (``indexed``). That is an n2 x n1 matrix by columns. The second pass fetches b rows
of it, n1 blocks at a skip of n2 / b, transposes, transforms, transposes back, and puts the blocks where it found them. In
the scratch set the result is in physical order. Indexed, block B of the result lies at :func:`locate_block` of B, a
permutation of the address's digits that needs no table; whoever reads goes through it.

Where nothing is stored between the passes, the exchange between them is the scratch set (layout ``together``): the b
blocks that a batch of the first pass has for one of the second travel as one record of b * b cells.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernels, memory, roots
from ..plans.planner import TransformPlan, choose_block_factors, choose_block_rows, plan_transform
from ..schemas import BLOCKS, POINTS
from . import stages

_BLOCK = pa.schema([("series_id", pa.int64()), ("block", pa.int64()), ("re", pa.list_(pa.float64())), ("im", pa.list_(pa.float64()))])


def plan_blocks(n: int, tasks: int = 8, n1: int | None = None, n2: int | None = None, b: int | None = None, **options) -> TransformPlan:
    """Factors with a common divisor to serve as the block, and that block."""
    if n1 is None and n2 is None:
        n1, n2 = choose_block_factors(n)
    n1, n2 = n1 or n // n2, n2 or n // n1
    b = b or choose_block_rows(n1, n2, tasks)
    if n1 % b or n2 % b:
        raise ValueError("the block must divide both factors")
    return plan_transform(n, "two_pass", tasks, n1=n1, n2=n2, io_rows=b, **options)


def locate_block(block: Column, plan: TransformPlan) -> Column:
    """Where the indexed layout keeps a block: batch q's i-th block is the i-th that the batch was fetched from."""
    skip = plan.n1 // plan.io_rows
    return (F.floor(block / plan.n2) + F.lit(skip) * F.pmod(block, F.lit(plan.n2))).cast("long")


def block_at(place: Column, plan: TransformPlan) -> Column:
    """The block that the indexed layout keeps at a place; the inverse of :func:`locate_block`."""
    skip = plan.n1 // plan.io_rows
    return (F.pmod(place, F.lit(skip)) * plan.n2 + F.floor(place / skip)).cast("long")


def locate(idx: Column, n1: int, n2: int, b: int) -> Column:
    """Stored address of cell ``idx`` of the result in the indexed layout."""
    plan = plan_blocks(n1 * n2, n1=n1, n2=n2, b=b)
    return (locate_block(F.floor(idx / b), plan) * b + F.pmod(idx, F.lit(b))).cast("long")


def _few_rows(buffer: tuple[np.ndarray, np.ndarray], plan: TransformPlan, rotate=None) -> None:
    """Transforms the rows of the buffer, ``vec_rows`` at a time, back into it."""
    re, im = buffer
    step = plan.vec_rows or min(len(re), 64)
    for low in range(0, len(re), step):
        own = slice(low, min(low + step, len(re)))
        x, y = kernels.transform(re[own], im[own], plan.sign, plan.kernel)
        if rotate:
            c, s = rotate(own)
            held = x * s
            x *= c
            x -= y * s
            y *= c
            y += held
        if not np.shares_memory(x, re):
            re[own], im[own] = x, y


def first_pass(re: np.ndarray, im: np.ndarray, low: int, plan: TransformPlan, table) -> tuple[np.ndarray, np.ndarray]:
    """b rows from row ``low``, given as n2 blocks of b in their buffer: rows of n2 in the same memory, done and rotated."""
    re, im = memory.tall_inplace(re), memory.tall_inplace(im)
    _few_rows((re, im), plan, lambda own: table.rows(np.arange(low + own.start, low + own.stop)))
    return re, im


def second_pass(re: np.ndarray, im: np.ndarray, plan: TransformPlan) -> tuple[np.ndarray, np.ndarray]:
    """b rows of the scratch set, given as n1 blocks of b in their buffer: the same, transformed, in the same memory."""
    re, im = memory.tall_inplace(re), memory.tall_inplace(im)
    _few_rows((re, im), plan)
    if plan.scale:
        re /= plan.n
        im /= plan.n
    return memory.wide_inplace(re), memory.wide_inplace(im)


def _buffer(t: pa.Table, at: np.ndarray, count: int, b: int) -> tuple[np.ndarray, np.ndarray]:
    """Fetched blocks, each at its place in a buffer of ``count`` of them."""
    if t.num_rows != count or len(np.unique(at)) != count:
        raise ValueError("blocks are missing or repeated")
    out = np.empty((count, b)), np.empty((count, b))
    for whole, name in zip(out, ("re", "im"), strict=True):
        low = 0
        for chunk in t.column(name).chunks:
            whole[at[low : low + len(chunk)]] = chunk.flatten().to_numpy().reshape(-1, b)
            low += len(chunk)
    return out


def _blocks(series: int, places: np.ndarray, re: np.ndarray, im: np.ndarray) -> pa.Table:
    """A buffer as records of its blocks, without a copy of the cells."""
    ends = pa.array(np.arange(len(places) + 1, dtype=np.int32) * (re.size // len(places)))
    lists = [pa.ListArray.from_arrays(ends, pa.array(x.ravel())) for x in (re, im)]
    return pa.Table.from_arrays([pa.array(np.full(len(places), series)), pa.array(places), *lists], schema=_BLOCK)


def to_blocks(points: DataFrame, b: int, cells: int = 1 << 16) -> DataFrame:
    """Points as stored blocks of b consecutive cells, about ``cells`` of them made at a time. One exchange."""
    some = max(1, cells // b)

    def run(key, t):
        order = np.argsort(t.column("idx").to_numpy())
        idx = t.column("idx").to_numpy()[order]
        if len(idx) % b or (idx != np.arange(len(idx)) + key[2].as_py() * some * b).any():
            raise ValueError("indexes must be 0..n-1, each once, in whole blocks")
        return _blocks(key[1].as_py(), idx[::b] // b, *(t.column(c).to_numpy()[order].reshape(-1, b) for c in ("re", "im")))

    rows = points.select("series_id", F.expr(f"idx div {some * b}").alias("q"), "idx", "re", "im")
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions", "8"))
    return stages.place(rows, "q", parts).groupBy("part", "series_id", "q").applyInArrow(run, BLOCKS)


def pass_one(cells: DataFrame, plan: TransformPlan, layout: str = "indexed") -> DataFrame:
    """Points, or stored blocks, to the blocks that the first pass stores, by their place in the layout. One exchange.

    ``together`` numbers records by batch of the first pass, then batch of the second.
    """
    n1, n2, b = plan.n1, plan.n2, plan.io_rows
    sent = cells.sparkSession.sparkContext.broadcast(roots.scheme(plan.roots, n1, n2, plan.sign))
    stored = "block" in cells.columns

    def run(key, t):
        q, i = key[2].as_py(), np.arange(n2)
        if stored:
            re, im = _buffer(t, t.column("k").to_numpy(), n2, b)
        else:
            re, im = stages._matrix(t, 0, n2, b, "k", "j")
        re, im = first_pass(re, im, q * b, plan, sent.value)
        if layout == "together":
            re, im = (x.reshape(b, n2 // b, b).transpose(1, 0, 2).reshape(n2 // b, -1) for x in (re, im))
            return _blocks(key[1].as_py(), q * (n2 // b) + np.arange(n2 // b), re, im)
        return _blocks(key[1].as_py(), q + n1 // b * i if layout == "indexed" else q * n2 + i, re, im)

    if stored:
        rows = cells.select("series_id", (F.col("block") % (n1 // b)).alias("q"), F.expr(f"block div {n1 // b}").alias("k"), "re", "im")
    else:
        rows = cells.select("series_id", (F.col("idx") % n1).alias("row"), F.expr(f"idx div {n1}").alias("k"), "re", "im")
        rows = rows.select("series_id", F.expr(f"row div {b}").alias("q"), (F.col("row") % b).alias("j"), "k", "re", "im")
    return stages.place(rows, "q", n1 // b).groupBy("part", "series_id", "q").applyInArrow(run, BLOCKS)


def pass_two(blocks: DataFrame, plan: TransformPlan, layout: str = "indexed", to_points: bool = False) -> DataFrame:
    """Stored blocks of the first pass to those of the result, each put back where it was; or to points. One exchange."""
    n1, n2, b = plan.n1, plan.n2, plan.io_rows
    skip, here = n2 // b, n1 // b

    def run(key, t):
        series, p = key[1].as_py(), key[2].as_py()
        count, width = (n1 // b, b * b) if layout == "together" else (n1, b)
        re, im = second_pass(*(x.reshape(n1, b) for x in _buffer(t, t.column("j").to_numpy(), count, width)), plan)
        if to_points:
            idx = (np.arange(p * b, p * b + b)[None] + n2 * np.arange(n1)[:, None]).ravel()
            return pa.Table.from_arrays([pa.array(np.full(len(idx), series)), pa.array(idx), pa.array(re.ravel()), pa.array(im.ravel())], schema=stages._POINT)
        found = p + skip * np.arange(n1)
        return _blocks(series, found // n2 + here * (found % n2) if layout == "indexed" else found, re, im)

    number = block_at(F.col("block"), plan) if layout == "indexed" else F.col("block")
    rows = blocks.select("series_id", "re", "im", number.alias("number")).withColumns({"p": F.col("number") % skip, "j": F.expr(f"number div {skip}")})
    return stages.place(rows.drop("number"), "p", skip).groupBy("part", "series_id", "p").applyInArrow(run, POINTS if to_points else BLOCKS)


def two_pass(points: DataFrame, n: int, n1: int | None = None, n2: int | None = None, sign: int = -1, io_rows: int | None = None, vec_rows: int | None = None, kernel: str = "autosort", root_scheme: str = "dynamic", scratch: str = "indexed", scale: bool = False) -> DataFrame:
    """Two sweeps in all, on blocks. ``indexed`` gives the points in virtual order; ``dataset`` in physical order.

    Without given factors, more than two are taken where rows don't fit into a task's buffer. Lengths whose factors have no
    common divisor have blocks of one cell and go through the tiles of the four-step method.
    """
    from . import methods

    if n1 is None and n2 is None and (out := methods._more_steps(points, n, sign, kernel, scale)) is not None:
        return out if scratch == "indexed" else stages.order_physical(out, n=n)
    options = {"sign": sign, "vec_rows": vec_rows, "kernel": kernel, "roots": root_scheme, "scale": scale}
    f1, f2 = (n1 or n // n2, n2 or n // n1) if n1 or n2 else choose_block_factors(n)
    if math.gcd(f1, f2) == 1:
        out = methods.four_step(points, n, n1, n2, sign, io_rows, vec_rows, kernel, root_scheme, scale=scale)
    else:
        plan = plan_blocks(n, methods._tasks(points), f1, f2, io_rows if io_rows and math.gcd(f1, f2) % io_rows == 0 else None, **options)
        out = pass_two(pass_one(points, plan, "together"), plan, "together", to_points=True)
    return out if scratch == "indexed" else stages.order_physical(out, n=n)


def two_pass_stored(points: DataFrame, plan: TransformPlan, layout: str = "indexed", store: str = "parquet") -> DataFrame:
    """The result as stored blocks, with the first pass's blocks in a store of their own between the passes."""
    from .store import materialize

    return materialize(pass_two(materialize(pass_one(points, plan, layout), store), plan, layout), store)


def read_blocks(blocks: DataFrame, plan: TransformPlan, layout: str = "indexed", low: int = 0, high: int | None = None) -> DataFrame:
    """Cells ``low`` to ``high`` of a stored result, in blocks fetched from where the layout keeps them."""
    b, high = plan.io_rows, plan.n if high is None else high
    wanted = blocks.sparkSession.range(low // b, -(-high // b)).withColumnRenamed("id", "number")
    wanted = wanted.withColumn("block", locate_block(F.col("number"), plan) if layout == "indexed" else F.col("number"))
    cells = wanted.join(blocks, "block").select("series_id", "number", F.posexplode(F.arrays_zip("re", "im")).alias("at", "c"))
    out = cells.select("series_id", (F.col("number") * b + F.col("at")).alias("idx"), F.col("c.re").alias("re"), F.col("c.im").alias("im"))
    return out.where((F.col("idx") >= low) & (F.col("idx") < high))
