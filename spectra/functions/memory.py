"""Transpositions of an array held in memory."""

from __future__ import annotations

import numpy as np


def naive(block: np.ndarray) -> np.ndarray:
    """Row by row into columns: strides of a whole row."""
    out = np.empty(block.shape[::-1], block.dtype)
    for i, row in enumerate(block):
        out[:, i] = row
    return out


def diagonal(block: np.ndarray) -> np.ndarray:
    """Square blocks: each diagonal is exchanged with its opposite, so no step strides by a power of two."""
    n = len(block)
    if block.shape != (n, n):
        raise ValueError("a square block is needed")
    out, i = block.copy(), np.arange(n)
    for d in range(1, n // 2 + 1):
        j = (i + d) % n
        out[i, j], out[j, i] = block[j, i], block[i, j]
    return out


def deinterleave_cycles(n_cols: int, half: int) -> list[list[tuple[int, int]]]:
    """Moves (source, destination) that bring even columns to the front and odd ones behind them, cycle by cycle."""
    target = lambda c: c // 2 + (c % 2) * half
    seen, out = set(), []
    for start in range(n_cols):
        if start in seen or target(start) == start:
            continue
        hole, moves = start, []
        while True:  # fill the hole with the column that belongs there
            seen.add(hole)
            source = 2 * hole if hole < half else 2 * (hole - half) + 1
            moves.append((source, hole))
            if source == start:
                break
            hole = source
        out.append(moves)
    return out


def _turn_squares(squares: np.ndarray) -> None:
    """Transposes (b, w, b) as w squares where they are, opposite diagonals of all of them at a time."""
    b = len(squares)
    i = np.arange(b)
    for d in range(1, b // 2 + 1):
        j = (i + d) % b
        own = i
        if 2 * d == b:  # this diagonal is its own opposite: half of it moves
            own, j = i[:d], j[:d]
        held = squares[own, :, j]
        squares[own, :, j] = squares[j, :, own]
        squares[j, :, own] = held


def wide_inplace(block: np.ndarray) -> np.ndarray:
    """b x (b * w) in C order to (b * w) x b in the same memory, with scratch of two rows.

    The square sub-blocks are transposed where they are. Then runs of b cells go from (row, sub-block) to (sub-block, row),
    one cell of every run at a time.
    """
    b, cols = block.shape
    if cols % b or not block.flags.c_contiguous:
        raise ValueError("the columns must be a multiple of the rows, in C order")
    squares, runs = block.reshape(b, cols // b, b), block.reshape(cols // b, b, b)
    _turn_squares(squares)
    for cell in range(b):
        runs[:, :, cell] = squares[:, :, cell].T.copy()
    return block.reshape(cols, b)


def tall_inplace(block: np.ndarray) -> np.ndarray:
    """(b * w) x b to b x (b * w) in the same memory: the steps of :func:`wide_inplace` backwards."""
    rows, b = block.shape
    if rows % b or not block.flags.c_contiguous:
        raise ValueError("the rows must be a multiple of the columns, in C order")
    squares, runs = block.reshape(b, rows // b, b), block.reshape(rows // b, b, b)
    for cell in range(b):
        squares[:, :, cell] = runs[:, :, cell].T.copy()
    _turn_squares(squares)
    return block.reshape(b, rows)
