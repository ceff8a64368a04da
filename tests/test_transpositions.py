"""Transpositions as algorithms: what a task holds, what a step may move, and that the variants differ in their plans."""

import numpy as np
import pytest

from spectra.functions import memory
from spectra.operators import transpose
from spectra.operators.store import materialize
from spectra.plans import digits


def matrix(spark, n1, n2):
    return spark.range(n1 * n2).selectExpr("0L as series_id", "id as idx", "cast(id * 7 % 1009 as double) as re", "cast(id as double) as im")


def check(df, n1, n2):
    rows = sorted((r.idx, r.re, r.im) for r in df.collect())
    want = np.arange(n1 * n2).reshape(n2, n1).T.ravel()
    assert [r[0] for r in rows] == list(range(n1 * n2))
    assert [r[2] for r in rows] == want.tolist() and [r[1] for r in rows] == (want * 7 % 1009).tolist()


@pytest.mark.parametrize(("rows", "cols", "block", "buffer", "passes"), [(8, 7, 6, 9, 2), (8, 7, 5, 10, 1), (5, 5, 2, 4, 1), (6, 4, 3, 4, 3), (3, 3, 2, 20, 1)])
def test_digit_passes_over_blocks(spark, rows, cols, block, buffer, passes):
    plan = digits.plan_digits(rows, cols, block, buffer)
    assert digits.passes_of(plan) == passes
    check(transpose.apply_digits(matrix(spark, 1 << rows, 1 << cols), plan, block, buffer, "memory"), 1 << rows, 1 << cols)


def test_digit_steps_keep_their_bounds(spark):
    plan = digits.plan_digits(8, 7, 6, 9)
    with pytest.raises(ValueError, match="less than a block or more than a buffer"):
        transpose.apply_digits(matrix(spark, 256, 128), plan, 7, 9)
    with pytest.raises(ValueError, match="less than a block or more than a buffer"):
        transpose.apply_digits(matrix(spark, 256, 128), plan, 6, 8)
    with pytest.raises(Exception, match="each once, in whole blocks"):
        transpose.apply_digits(matrix(spark, 256, 128).where("idx >= 64"), plan, 6, 9, "memory").collect()


def test_opposing_pairs(spark):
    tiles = transpose.tiles_of(matrix(spark, 64, 64), 64, 64, 16)
    check(transpose.points_from_tiles(transpose.square_pairs(tiles), 64, 16), 64, 64)
    twice = tiles.unionAll(tiles.where("tile_row = 1 and tile_col = 2"))
    with pytest.raises(Exception, match="there once each"):
        transpose.square_pairs(twice).collect()


def test_columns_by_cycles_and_by_row_batches(spark):
    tiles = materialize(transpose.tiles_of(matrix(spark, 128, 64), 128, 64, 8), "memory")
    plans = []
    for how in ("cycles", "row_batches"):
        out = transpose.two_to_one(tiles, 8, 8, how, "memory")
        plans.append(out._jdf.queryExecution().executedPlan().toString())
        check(transpose.points_from_tiles(out, 64, 8), 128, 64)
    assert "cycle_id" in plans[0] and "cycle_id" not in plans[1]
    stored = tiles.withColumnRenamed("tile_col", "stored").where("stored <> 3")
    with pytest.raises(Exception, match="missing or repeated"):
        transpose._by_row_batches(stored, 8).collect()


def test_cycles_of_eight_columns():
    assert memory.deinterleave_cycles(8, 4) == [[(2, 1), (4, 2), (1, 4)], [(6, 3), (5, 6), (3, 5)]]
