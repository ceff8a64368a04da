"""Cost model: sweeps, cells of scratch, operations, block transfers. A cell is one 64-bit word, a point is two cells."""

from __future__ import annotations

import math

from ..functions.kernels import radices
from .digits import pass_count


def passes(method: str, m: int, radix: int = 2, fused: bool = True) -> int:
    """Full read-and-write sweeps over the stored data."""
    return {"four_step": 3 if fused else 4, "six_step": 5, "minimal_scratch": 3 if m % 2 == 0 else 4, "two_pass": 2, "radix": len(radices(1 << m, radix))}[method]


def exchanges(method: str, m: int, radix: int = 2, physical: bool = False) -> int:
    """Shuffles of this engine's plans."""
    return {"four_step": 2, "six_step": 3, "minimal_scratch": 2, "two_pass": 2, "radix": len(radices(1 << m, radix))}[method] + physical


def root_cells(n1: int, n2: int, a: int, b: int) -> float:
    return 2 * a * b + 2 * a * n2 / b + 2 * b * n1 / a + 2 * n1 * n2 / (a * b)


def balanced_root_cells(n: int) -> float:
    return 8 * math.sqrt(n)


def step_scratch(kind: str, length: int, b: int = 1, v: int = 1, inplace: bool = False) -> int:
    """Cells of one transform step: 'full' for all rows at once, 'vector' in batches of v, 'block' in batches of b, 'row' one by one."""
    if kind == "full":
        return 2 * length * b
    if kind == "vector":
        return (2 if inplace else 4) * v * length
    if kind == "block":
        return 2 * b * length + (0 if inplace else 2 * v * length)
    return (2 if inplace else 4) * length


def transpose_scratch(kind: str, b: int = 0, n1: int = 0, n2: int = 0, buffer: int = 0) -> int:
    return {"square": 2 * b * b, "two_to_one": 2 * b * b, "cycles": 2 * n2, "row_batches": b * n1, "digits": 2 * buffer}[kind]


def two_pass_cells(b: int, r: int) -> int:
    return 2 * (b + 5) * r


def table_scratch(m: int, b: int = 512, v: int = 64, cap_rows: bool = False) -> int:
    """The printed totals: row buffer, kernel buffer, root tables of 64 x 64 blocks and row buffers of the rest."""
    r = 1 << -(-m // 2)
    rows = min(b, r) if cap_rows else b
    return 2 * rows * r + 4 * v * r + 2 * 64 * 64 + 9 * r + 2 * (1 << m) // 64**2 + 42


def block_transfers(n: int, b: int, sweeps: int) -> int:
    """Blocks of b cells read and written, real and imaginary parts."""
    return 4 * n // b * sweeps


def max_m(memory_cells: int, external_cells: int, b: int = 512) -> int:
    """Largest m whose vector fits outside and whose two-pass buffers fit inside."""
    m = 0
    while 2 << (m + 1) <= external_cells and two_pass_cells(b, 1 << -(-(m + 1) // 2)) <= memory_cells:
        m += 1
    return m


def digit_passes(lg_rows: int, lg_cols: int, lg_block: int, lg_buffer: int) -> int:
    return pass_count(lg_rows, lg_cols, lg_block, lg_buffer)
