"""Random objects, regenerated anywhere from (seed, role, number): nothing random is ever shipped or stored."""

from __future__ import annotations

import zlib

import numpy as np


def stream(seed: int, role: str, number: int = 0) -> np.random.Generator:
    """A counter-based generator of its own for each role and number."""
    return np.random.Generator(np.random.Philox(np.random.SeedSequence([seed & 0xFFFFFFFF, zlib.crc32(role.encode()), number])))


def random_signs(seed: int, d: int, number: int = 0) -> np.ndarray:
    return stream(seed, "signs", number).integers(0, 2, d).astype(np.float64) * 2 - 1


def gaussian_diagonal(seed: int, d: int, number: int = 0) -> np.ndarray:
    return stream(seed, "diagonal", number).standard_normal(d)


def random_permutation(seed: int, d: int, number: int = 0) -> np.ndarray:
    return stream(seed, "permutation", number).permutation(d)


def dense_gaussian_matrix(seed: int, rows: int, d: int, number: int = 0) -> np.ndarray:
    return stream(seed, "dense", number).standard_normal((rows, d))


def cauchy_matrix(seed: int, rows: int, d: int, number: int = 0) -> np.ndarray:
    return stream(seed, "cauchy", number).standard_cauchy((rows, d))


def sparse_gaussian_matrix(seed: int, rows: int, d: int, density: float, number: int = 0) -> np.ndarray:
    """Entries are normal with variance 1/density where a coin of that probability falls, else zero."""
    rng = stream(seed, "sparse", number)
    chosen = rng.random((rows, d)) < density
    return np.where(chosen, rng.standard_normal((rows, d)) / np.sqrt(density), 0.0)


def offsets(seed: int, n: int, w: float, number: int = 0) -> np.ndarray:
    return stream(seed, "offsets", number).random(n) * w


def coordinate_groups(seed: int, groups: int, width: int, d: int, turns: int, reuse: str) -> np.ndarray:
    """For each group, `width` coordinates of the turns * d computed ones: without replacement inside a group; across groups
    independent, or disjoint. Group g draws from rotation g modulo turns."""
    if reuse == "disjoint":
        order = np.concatenate([stream(seed, "sampling", t).permutation(d) + t * d for t in range(turns)])
        return order[: groups * width].reshape(groups, width)
    return np.stack([stream(seed, "sampling", g).permutation(d)[:width] + (g % turns) * d for g in range(groups)])
