"""Transforms of the rows of a batch held in memory: (rows, length) arrays of real and imaginary parts, kept apart.

Every kernel takes and returns float64 arrays in row-major order and does not scale. ``sign`` is that of the exponent.
"""

from __future__ import annotations

import numpy as np

Pair = tuple[np.ndarray, np.ndarray]


def prime_factors(n: int) -> list[int]:
    out, p = [], 2
    while p * p <= n:
        while n % p == 0:
            out.append(p)
            n //= p
        p += 1
    return out + [n] * (n > 1)


def radices(n: int, largest: int = 2) -> list[int]:
    """Factors of n, with twos gathered to ``largest`` (2, 4 or 8) as far as they go."""
    own = prime_factors(n)
    twos, rest, step = own.count(2), [p for p in own if p > 2], largest.bit_length() - 1
    return [largest] * (twos // step) + ([1 << twos % step] if twos % step else []) + rest


def _unit(numerator: np.ndarray, n: int, sign: int) -> Pair:
    """cos and sin of sign * 2 pi * (numerator mod n) / n."""
    angle = sign * 2 * np.pi * ((numerator % n) / n)
    return np.cos(angle), np.sin(angle)


def autosort(re: np.ndarray, im: np.ndarray, sign: int = -1, largest: int = 2) -> Pair:
    """Self-ordering transform: sweeps between two buffers, no reordering at the end.

    After sweeps over factors with product s, the buffer is (rows, length / s, s): what is left of the input index, then
    the output digits found so far.
    """
    rows, n = re.shape
    re, im, done = re.reshape(rows, n, 1), im.reshape(rows, n, 1), 1
    for f in radices(n, largest):
        left = re.shape[1] // f
        a, b = re.reshape(rows, f, left, done), im.reshape(rows, f, left, done)
        pos = np.arange(left)
        out_re, out_im = np.empty((rows, left, f, done)), np.empty((rows, left, f, done))
        for v in range(f):
            c, s = _unit(np.arange(f) * v, f, sign)
            x, y = np.zeros((rows, left, done)), np.zeros((rows, left, done))
            for u in range(f):
                x += a[:, u] * c[u] - b[:, u] * s[u]
                y += a[:, u] * s[u] + b[:, u] * c[u]
            c, s = (t[None, :, None] for t in _unit(pos * v, f * left, sign))
            out_re[:, :, v], out_im[:, :, v] = x * c - y * s, x * s + y * c
        done *= f
        re, im = out_re.reshape(rows, left, done), out_im.reshape(rows, left, done)
    return re.reshape(rows, n), im.reshape(rows, n)


def bit_reversal(n: int) -> np.ndarray:
    out = np.zeros(1, np.int64)
    while len(out) < n:
        out = np.concatenate([2 * out, 2 * out + 1])
    return out


def inplace(re: np.ndarray, im: np.ndarray, sign: int = -1) -> Pair:
    """Butterflies within the buffer given, after its cells have been swapped into the order of reversed digits.

    Powers of two only. What is held beside the buffer are temporaries of half of it.
    """
    rows, n = re.shape
    if n & (n - 1):
        raise ValueError("the kernel in place takes lengths that are powers of two")
    order = bit_reversal(n)
    low = np.flatnonzero(order > np.arange(n))
    high, half = order[low], 1
    for x in (re, im):
        held = x[:, low]
        x[:, low] = x[:, high]
        x[:, high] = held
    while half < n:
        a, b = re.reshape(rows, -1, 2, half), im.reshape(rows, -1, 2, half)
        c, s = _unit(np.arange(half), 2 * half, sign)
        x = a[:, :, 1] * c
        x -= b[:, :, 1] * s
        y = b[:, :, 1]  # turned in place: its real part is in x
        y *= c
        y += a[:, :, 1] * s
        a[:, :, 1] = a[:, :, 0]
        a[:, :, 1] -= x
        a[:, :, 0] += x
        x[:] = b[:, :, 0]
        b[:, :, 0] += y
        np.subtract(x, y, out=y)
        half *= 2
    return re, im


def library(re: np.ndarray, im: np.ndarray, sign: int = -1) -> Pair:
    """The numeric library's simultaneous transform."""
    z = re + 1j * im
    z = np.fft.fft(z, axis=1) if sign < 0 else np.fft.ifft(z, axis=1) * z.shape[1]
    return np.ascontiguousarray(z.real), np.ascontiguousarray(z.imag)


def radix4(re: np.ndarray, im: np.ndarray, sign: int = -1) -> Pair:
    return autosort(re, im, sign, 4)


def radix8(re: np.ndarray, im: np.ndarray, sign: int = -1) -> Pair:
    return autosort(re, im, sign, 8)


def chirp(re: np.ndarray, im: np.ndarray, sign: int = -1) -> Pair:
    """Any length, also prime, as a convolution with a chirp on a padded power of two."""
    rows, n = re.shape
    size = 1 << (2 * n - 1).bit_length()
    c, s = _unit(np.arange(n, dtype=np.int64) ** 2, 2 * n, sign)
    x, y = np.zeros((rows, size)), np.zeros((rows, size))
    x[:, :n], y[:, :n] = re * c - im * s, re * s + im * c
    p, q = np.zeros((1, size)), np.zeros((1, size))
    p[0, :n], q[0, :n] = c, -s
    p[0, size - n + 1 :], q[0, size - n + 1 :] = c[1:][::-1], -s[1:][::-1]
    (x, y), (p, q) = autosort(x, y, -1, 4), autosort(p, q, -1, 4)
    x, y = autosort(x * p - y * q, x * q + y * p, 1, 4)
    x, y = x[:, :n] / size, y[:, :n] / size
    return x * c - y * s, x * s + y * c


KERNELS = {"autosort": autosort, "inplace": inplace, "library": library, "radix4": radix4, "radix8": radix8, "chirp": chirp}


def transform(re: np.ndarray, im: np.ndarray, sign: int = -1, kernel: str = "autosort", vec_rows: int | None = None) -> Pair:
    """Rows in sub-batches of ``vec_rows``; a length with a large prime factor goes to the chirp kernel.

    The kernel ``inplace`` works in the arrays given, whole or by sub-batches, and gives them back.
    """
    if re.shape[1] == 1:
        return re.copy(), im.copy()
    if kernel == "inplace" and re.flags.c_contiguous and im.flags.c_contiguous and re.flags.writeable and im.flags.writeable:
        for i in range(0, len(re), vec_rows or len(re)):
            inplace(re[i : i + (vec_rows or len(re))], im[i : i + (vec_rows or len(re))], sign)
        return re, im
    if kernel in ("autosort", "radix4", "radix8") and max(prime_factors(re.shape[1])) > 61:
        kernel = "chirp"
    fn, step = KERNELS[kernel], vec_rows or len(re)
    own = np.array if kernel == "inplace" else np.ascontiguousarray  # that kernel writes into what it is given
    if step >= len(re):
        return fn(own(re), own(im), sign)
    out = np.empty(re.shape), np.empty(re.shape)
    for i in range(0, len(re), step):
        out[0][i : i + step], out[1][i : i + step] = fn(own(re[i : i + step]), own(im[i : i + step]), sign)
    return out
