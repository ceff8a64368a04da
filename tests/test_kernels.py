import numpy as np
import pytest

from spectra.functions import kernels, memory, roots

RNG = np.random.default_rng(0)


@pytest.mark.parametrize("n", [1, 2, 3, 8, 12, 25, 32, 60, 64, 97, 128, 997])
@pytest.mark.parametrize("kernel", ["autosort", "inplace", "radix4", "radix8", "library", "chirp"])
@pytest.mark.parametrize("sign", [-1, 1])
def test_kernels_agree_with_the_library(n, kernel, sign):
    x, y = RNG.normal(size=(2, 5, n))
    want = np.fft.fft(x + 1j * y, axis=1) if sign < 0 else np.fft.ifft(x + 1j * y, axis=1) * n
    if kernel == "inplace" and n & (n - 1):
        with pytest.raises(ValueError, match="powers of two"):
            kernels.transform(x, y, sign, kernel, vec_rows=2)
        return
    re, im = kernels.transform(x, y, sign, kernel, vec_rows=2)
    assert n == 1 or (re is x) == (kernel == "inplace")  # that kernel works in the buffer given
    assert np.abs(re + 1j * im - want).max() <= 1e-10 * max(1, n)


def test_kernels_leave_their_input():
    """All but the one that works in place."""
    x, y = RNG.normal(size=(2, 3, 16))
    a, b = x.copy(), y.copy()
    for kernel in kernels.KERNELS.keys() - {"inplace"}:
        kernels.transform(x, y, -1, kernel)
        assert (x == a).all() and (y == b).all()


@pytest.mark.parametrize("n1,n2,a,b", [(256, 256, 16, 16), (240, 250, 16, 64), (7, 5, 2, 3), (64, 128, 64, 64), (1, 9, 1, 4)])
def test_dynamic_roots(n1, n2, a, b):
    worst, rms = roots.root_error(n1, n2, a, b)
    assert worst <= 4e-15 and rms <= 1e-15


def test_dynamic_root_cells():
    from spectra.plans.cost import balanced_root_cells, root_cells

    d = roots.DynamicRoots(256, 256, 16, 16)
    assert d.cells == root_cells(256, 256, 16, 16) == balanced_root_cells(65536)


@pytest.mark.parametrize("n", [1, 2, 5, 8, 16])
def test_memory_transposes(n):
    x = RNG.normal(size=(n, n))
    assert (memory.diagonal(x) == x.T).all() and (memory.naive(x) == x.T).all()
    wide = RNG.normal(size=(n, 4 * n))
    assert (memory.wide_inplace(wide.copy()) == wide.T).all()


def test_column_cycles_example():
    assert memory.deinterleave_cycles(8, 4) == [[(2, 1), (4, 2), (1, 4)], [(6, 3), (5, 6), (3, 5)]]


@pytest.mark.parametrize("half", [1, 2, 4, 16, 256])
def test_column_cycles_are_the_permutation(half):
    moves = [m for c in memory.deinterleave_cycles(2 * half, half) for m in c]
    assert len({d for _, d in moves}) == len(moves)
    assert all(d == s // 2 + s % 2 * half for s, d in moves)


def test_tables_stay_small():
    assert roots.table_sides(1 << 10, 1 << 10) == (64, 64)
    a, b = roots.table_sides(1 << 21, 1 << 21)
    n1 = n2 = 1 << 21
    assert 2 * a * b + 2 * a * n2 // b + 2 * b * n1 // a + 2 * n1 * n2 // (a * b) <= roots.MAX_CELLS
    assert isinstance(roots.scheme("dynamic", 1 << 26, 1 << 26), roots.DirectRoots)
    with pytest.raises(ValueError):
        roots.scheme("full", 1 << 13, 1 << 13)
