"""Choice of factors, batch sizes and method; a plan is fixed before any DataFrame is made."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

#: Bytes of a task's buffer that a plan aims at, and points that one task transforms by itself.
TASK_BYTES, ONE_TASK_POINTS = 256 << 20, 1 << 20
#: Rows that a batch must be able to hold, or a factor is added: tiles are that wide at least.
LEAST_ROWS = 64


@dataclass(frozen=True)
class TransformPlan:
    method: str
    n: int
    n1: int
    n2: int
    io_rows: int
    vec_rows: int | None = None
    kernel: str = "autosort"
    roots: str = "dynamic"
    order: str = "virtual"
    store: str = "shuffle"
    sign: int = -1
    scale: bool = False

    @property
    def task_bytes(self) -> int:
        """Re and im of a batch of rows, and the kernel's second buffer."""
        r = max(self.n1, self.n2)
        return 16 * r * (self.io_rows + (0 if self.kernel == "inplace" else self.vec_rows or self.io_rows))

    def inverse(self) -> TransformPlan:
        return replace(self, sign=-self.sign, scale=not self.scale)


def choose_factors(n: int, power_of_two_tall: bool = True) -> tuple[int, int]:
    """The divisor pair nearest to the square root; the larger first if asked for."""
    if n < 1:
        raise ValueError("a transform needs at least one point")
    a = next(d for d in range(int(n**0.5) + 1, 0, -1) if n % d == 0 and d * d <= n)
    return (n // a, a) if power_of_two_tall else (a, n // a)


def choose_block_factors(n: int) -> tuple[int, int]:
    """The divisor pair, of those up to eight times apart, with the largest common divisor up to 64, then the nearest."""
    pairs = [(n // d, d) for d in range(1, int(n**0.5) + 1) if n % d == 0]
    near = [x for x in pairs if x[0] <= 8 * x[1]] or pairs[-1:]
    return max(near, key=lambda x: (min(64, math.gcd(*x)), x[1]))


def choose_block_rows(n1: int, n2: int, tasks: int = 8, task_bytes: int = TASK_BYTES) -> int:
    """Cells of a block, which are rows of a batch: the largest common divisor that the buffer takes and tasks share."""
    g = math.gcd(n1, n2)
    most = choose_io_rows(n1, n2, tasks, task_bytes)
    return max(d for d in range(1, min(g, max(1, most)) + 1) if g % d == 0)


def choose_io_rows(n1: int, n2: int, tasks: int = 8, task_bytes: int = TASK_BYTES) -> int:
    """Rows of a batch: as many as the task's buffer takes, but no fewer batches than tasks."""
    r = max(n1, n2)
    return max(1, min(task_bytes // (32 * r), -(-min(n1, n2) // tasks)))


def choose_levels(n: int, task_bytes: int = TASK_BYTES, least_rows: int = LEAST_ROWS) -> list[int]:
    """Two factors if ``least_rows`` rows fit into a task's buffer, else three or more near-equal ones."""
    levels = 2
    while True:
        factors, left = [], n
        for k in range(levels, 1, -1):
            goal = left ** (1 / k)
            divisors = [d for d in range(1, int(goal * 2) + 2) if left % d == 0]
            factors.append(min(divisors, key=lambda d: abs(d - goal)))
            left //= factors[-1]
        factors.append(left)
        if 32 * least_rows * max(factors) <= task_bytes or levels > 6 or max(factors) == n:
            return factors
        levels += 1


def choose_method(n: int, series: int = 1, physical: bool = False, scratch_set: bool = True) -> str:
    """One task a series for short vectors; two passes with a scratch set or virtual order; else minimal scratch."""
    if n <= ONE_TASK_POINTS and (series > 1 or n <= 1 << 11):
        return "library"
    return "two_pass" if scratch_set or not physical else "minimal_scratch"


def plan_transform(n: int, method: str | None = None, tasks: int = 8, **options) -> TransformPlan:
    n1, n2 = options.pop("n1", None), options.pop("n2", None)
    if n1 is None or n2 is None:
        n1, n2 = choose_factors(n) if n1 is None and n2 is None else (n1 or n // n2, n2 or n // n1)
    if n1 * n2 != n:
        raise ValueError("n1 * n2 must be n")
    if min(n1, n2) == 1 and n > ONE_TASK_POINTS:
        raise ValueError("a long vector of prime length has no rows to split into; pad it or convolve it with a chirp")
    io_rows = options.pop("io_rows", None) or choose_io_rows(n1, n2, tasks)
    return TransformPlan(method or choose_method(n), n, n1, n2, io_rows, **options)


def prune_bins(plan: TransformPlan, low: int, high: int) -> list[int]:
    """Second-stage batches that hold any output address in low..high-1: address c + n2 * d lies in batch c // io_rows."""
    if high - low >= plan.n2:
        return list(range(-(-plan.n2 // plan.io_rows)))
    return sorted({u % plan.n2 // plan.io_rows for u in range(low, high)})
