"""Hadamard transforms with entries of plus and minus one in natural order: H[i, j] = (-1)^bit_count(i & j)."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

BLOCK = 1 << 16


def hadamard_entry(i: int, j: int) -> int:
    return -1 if (i & j).bit_count() & 1 else 1


def hadamard_row(i: int, d: int) -> np.ndarray:
    """Row i, which is also the diagonal that turns row 0 into it."""
    return np.array([hadamard_entry(i, j) for j in range(d)], np.float64)


@lru_cache(maxsize=16)
def hadamard_matrix(d: int) -> np.ndarray:
    """The whole matrix; for small d, and as the factor of larger ones."""
    bits = np.arange(d)
    parity = np.bitwise_count(bits[:, None] & bits[None, :]) & 1
    return 1.0 - 2.0 * parity


def _check(d: int) -> None:
    if d < 1 or d & (d - 1):
        raise ValueError("the length must be a power of two")


def hadamard(batch: np.ndarray, normalised: bool = False) -> np.ndarray:
    """Transform every row. The index is split into two halves of its bits, so two small matrix products do the work of the
    whole matrix: O(d (a + b)) with a * b = d, at the speed of BLAS."""
    n, d = batch.shape
    _check(d)
    a = 1 << (d.bit_length() - 1) // 2
    b = d // a
    left, right = hadamard_matrix(a), hadamard_matrix(b)
    out, step = np.empty((n, d)), max(8, BLOCK // d)
    for i in range(0, n, step):  # a block of rows stays in the processor's cache between the two products
        part = batch[i : i + step]
        out[i : i + step] = (left @ (part.reshape(-1, b) @ right).reshape(len(part), a, b)).reshape(len(part), d)
    if normalised:
        out /= np.sqrt(d)
    return out


def hadamard_butterfly(batch: np.ndarray) -> np.ndarray:
    """The same in log2(d) rounds of sums and differences."""
    n, d = batch.shape
    _check(d)
    out, half = batch.astype(np.float64), 1
    while half < d:
        pairs = out.reshape(n, d // (2 * half), 2, half)
        out = np.stack([pairs[:, :, 0] + pairs[:, :, 1], pairs[:, :, 0] - pairs[:, :, 1]], axis=2).reshape(n, d)
        half *= 2
    return out


def hadamard_rows(batch: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Chosen outputs only. The high bits of all indexes share one small transform; then each output sums one block column."""
    n, d = batch.shape
    _check(d)
    b = 1
    while b * 2 <= max(1, len(rows)) and b < d:
        b *= 2
    folded = (hadamard_matrix(b) @ batch.reshape(n, b, d // b)) if b > 1 else batch.reshape(n, 1, d)
    high, low = np.asarray(rows) // (d // b), np.asarray(rows) % (d // b)
    inner = 1.0 - 2.0 * (np.bitwise_count(low[:, None] & np.arange(d // b)[None, :]) & 1)
    return np.einsum("nrj,rj->nr", folded[:, high, :], inner, optimize=True)


def hadamard_column(vec: Column, d: int) -> Column:
    """The transform as a Catalyst expression: log2(d) rounds of a higher-order function; for small d and for checking."""
    _check(d)

    def round_of(half: int):
        return lambda v: F.transform(
            F.sequence(F.lit(0), F.lit(d - 1)),
            lambda i: F.when(i.bitwiseAND(half) == 0, F.get(v, i) + F.get(v, i + half)).otherwise(F.get(v, i - half) - F.get(v, i)),
        )

    out, half = vec, 1
    while half < d:
        out = F.transform(F.array(out), round_of(half))[0]
        half *= 2
    return out
