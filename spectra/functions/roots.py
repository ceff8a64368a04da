"""Roots of unity exp(sign * 2 pi i * j * k / n): evaluated, tabulated in full, or made from four small tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


#: Cells of root tables that may be sent to every task.
MAX_CELLS = 1 << 25


def unit(numerator: np.ndarray, n: int, sign: int) -> tuple[np.ndarray, np.ndarray]:
    angle = sign * 2 * np.pi * ((numerator % n) / n)
    return np.cos(angle), np.sin(angle)


def steps(first: int, step: int, count: int, k: np.ndarray, n: int, sign: int) -> np.ndarray:
    """Roots of (first + step * j) * k for j < count, (count, len(k)) complex numbers: products of two short tables."""
    few = 1 << -(-max(0, count - 1).bit_length() // 2)
    high, low = (np.empty((size, len(k)), complex) for size in (-(-count // few), few))
    high.real, high.imag = unit((first + step * few * np.arange(len(high)))[:, None] * k, n, sign)
    low.real, low.imag = unit((step * np.arange(few))[:, None] * k, n, sign)
    return (high[:, None] * low).reshape(-1, len(k))[:count]


def direct(j: Column, k: Column, n: int, sign: int = -1) -> tuple[Column, Column]:
    """Columns of a root; the integer product is reduced before it becomes an angle."""
    angle = F.pmod(j * k, F.lit(n)) / F.lit(float(n)) * F.lit(sign * 2 * np.pi)
    return F.cos(angle), F.sin(angle)


def full_table(spark: SparkSession, n1: int, n2: int, sign: int = -1) -> DataFrame:
    """(j, k, re, im) for all j < n1, k < n2."""
    cells = spark.range(n1 * n2).select((F.col("id") % n1).alias("j"), F.expr(f"id div {n1}").alias("k"))
    re, im = direct(F.col("j"), F.col("k"), n1 * n2, sign)
    return cells.select("j", "k", re.alias("re"), im.alias("im"))


class DynamicRoots:
    """Four tables whose products give any root: the first block, spikes along two edges, and the block corners.

    With j = a*jh + jl and k = b*kh + kl, the exponent j*k falls apart into jl*kl, jl*b*kh, a*jh*kl and a*jh*b*kh.
    """

    def __init__(self, n1: int, n2: int, a: int = 64, b: int = 64, sign: int = -1):
        self.n1, self.n2, self.a, self.b, self.sign = n1, n2, a, b, sign
        self.n = n = n1 * n2
        low_j, low_k = np.arange(a), np.arange(b)
        high_j, high_k = a * np.arange(-(-n1 // a)), b * np.arange(-(-n2 // b))
        self.first = unit(np.outer(low_j, low_k), n, sign)
        self.top = unit(np.outer(low_j, high_k), n, sign)
        self.left = unit(np.outer(high_j, low_k), n, sign)
        self.corner = unit(np.outer(high_j, high_k), n, sign)

    @property
    def cells(self) -> int:
        return sum(2 * t[0].size for t in (self.first, self.top, self.left, self.corner))

    def rows(self, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Roots of whole rows, (len(j), n2). Per row block, the first block times the left spike is formed once."""
        high, low = j // self.a, j % self.a
        groups = np.unique(high)
        re = im = None
        for h in groups:
            own = np.flatnonzero(high == h)
            lo = low[own]
            fr, fi = self.first[0][lo], self.first[1][lo]
            lr, li = self.left[0][h], self.left[1][h]
            qr, qi = fr * lr - fi * li, fr * li + fi * lr
            tr, ti = self.top[0][lo], self.top[1][lo]
            cr, ci = self.corner[0][h], self.corner[1][h]
            gr, gi = tr * cr - ti * ci, tr * ci + ti * cr
            shape = (len(own), -1)
            full_re = (qr[:, None, :] * gr[:, :, None] - qi[:, None, :] * gi[:, :, None]).reshape(shape)
            full_im = (qr[:, None, :] * gi[:, :, None] + qi[:, None, :] * gr[:, :, None]).reshape(shape)
            if len(groups) == 1:
                return full_re[:, : self.n2], full_im[:, : self.n2]
            if re is None:
                re, im = np.empty((len(j), self.n2)), np.empty((len(j), self.n2))
            re[own], im[own] = full_re[:, : self.n2], full_im[:, : self.n2]
        return re, im


class DirectRoots:
    """Evaluated when asked for."""

    def __init__(self, n1: int, n2: int, sign: int = -1):
        self.n2, self.n, self.sign = n2, n1 * n2, sign

    def rows(self, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return unit(np.outer(j, np.arange(self.n2)), self.n, self.sign)


class FullRoots(DirectRoots):
    """The whole table, made once and looked up."""

    def __init__(self, n1: int, n2: int, sign: int = -1):
        super().__init__(n1, n2, sign)
        self.table = unit(np.outer(np.arange(n1), np.arange(n2)), self.n, sign)

    def rows(self, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.table[0][j], self.table[1][j]


def table_sides(n1: int, n2: int) -> tuple[int, int]:
    """Sides of the first block: 64 by 64, or near the square roots of n1 and n2 where those tables would grow too large."""
    a, b = (1 << max(6, (max(1, x - 1).bit_length() + 1) // 2) for x in (n1, n2))
    return min(a, n1), min(b, n2)


def scheme(name: str, n1: int, n2: int, sign: int = -1, a: int | None = None, b: int | None = None):
    """Roots to send to the tasks. Dynamic tables have about 8 sqrt(n) cells; their size is checked, and roots are
    evaluated where it is too large."""
    if name == "dynamic":
        sides = table_sides(n1, n2)
        a, b = min(a or sides[0], n1), min(b or sides[1], n2)
        cells = 2 * a * b + 2 * a * -(-n2 // b) + 2 * b * -(-n1 // a) + 2 * -(-n1 // a) * -(-n2 // b)
        return DynamicRoots(n1, n2, a, b, sign) if cells <= MAX_CELLS else DirectRoots(n1, n2, sign)
    if name == "full" and 2 * n1 * n2 > MAX_CELLS:
        raise ValueError("the full table is too large to be sent to every task")
    return {"direct": DirectRoots, "full": FullRoots}[name](n1, n2, sign)


def dynamic_table(spark: SparkSession, n1: int, n2: int, a: int = 64, b: int = 64, sign: int = -1) -> DataFrame:
    """(j, k, re, im) from the four tables, as a plan of joins with the small tables."""
    n = n1 * n2

    def small(rows: int, cols: int, sj: int, sk: int, name: str) -> DataFrame:
        cells = spark.range(rows * cols).select((F.col("id") % rows).alias(f"{name}_j"), F.expr(f"id div {rows}").alias(f"{name}_k"))
        re, im = direct(F.col(f"{name}_j") * sj, F.col(f"{name}_k") * sk, n, sign)
        return cells.withColumns({f"{name}_re": re, f"{name}_im": im})

    blocks_j, blocks_k = -(-n1 // a), -(-n2 // b)
    cells = spark.range(n).select((F.col("id") % n1).alias("j"), F.expr(f"id div {n1}").alias("k"))
    cells = cells.withColumns({"jl": F.col("j") % a, "jh": F.expr(f"j div {a}"), "kl": F.col("k") % b, "kh": F.expr(f"k div {b}")})
    for name, table, j, k in (("f", small(a, b, 1, 1, "f"), "jl", "kl"), ("t", small(a, blocks_k, 1, b, "t"), "jl", "kh"), ("l", small(blocks_j, b, a, 1, "l"), "jh", "kl"), ("c", small(blocks_j, blocks_k, a, b, "c"), "jh", "kh")):
        cells = cells.join(table, (F.col(j) == F.col(f"{name}_j")) & (F.col(k) == F.col(f"{name}_k")))
    re, im = F.col("f_re"), F.col("f_im")
    for name in ("t", "l", "c"):
        x, y = F.col(f"{name}_re"), F.col(f"{name}_im")
        re, im = re * x - im * y, re * y + im * x
    return cells.select("j", "k", re.alias("re"), im.alias("im"))


def root_error(n1: int, n2: int, a: int = 64, b: int = 64, sign: int = -1, step: int = 256) -> tuple[float, float]:
    """(largest, root mean square) absolute difference of the products from evaluated roots."""
    dynamic, exact = DynamicRoots(n1, n2, a, b, sign), DirectRoots(n1, n2, sign)
    worst, total = 0.0, 0.0
    for low in range(0, n1, step):
        j = np.arange(low, min(n1, low + step))
        (x, y), (p, q) = dynamic.rows(j), exact.rows(j)
        gap = np.hypot(x - p, y - q)
        worst, total = max(worst, float(gap.max())), total + float((gap**2).sum())
    return worst, (total / (n1 * n2)) ** 0.5
