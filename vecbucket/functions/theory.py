"""Collision probabilities, recall, bounds and operation counts: plain arithmetic on the driver."""

from __future__ import annotations

import math

import numpy as np

from vecbucket.functions.hadamard import hadamard
from vecbucket.params import LshParams


def normal_cdf(x: float) -> float:
    return 0.5 * math.erfc(-x / math.sqrt(2))


def collision_probability(u: float, w: float = 4.0) -> float:
    """Chance that one rounded projection agrees for vectors at distance u; 1 at distance 0, falling with u."""
    if u <= 0:
        return 1.0
    r = w / u
    return 1 - 2 * normal_cdf(-r) - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def collision_probability_numeric(u: float, w: float = 4.0, steps: int = 20000) -> float:
    """The same by quadrature over the projected difference, whose absolute value is half-normal."""
    t = (np.arange(steps) + 0.5) * (w / steps)
    return float(np.sum(2 / (u * math.sqrt(2 * math.pi)) * np.exp(-((t / u) ** 2) / 2) * (1 - t / w)) * (w / steps))


def bucket_probability(u: float, k: int, w: float = 4.0) -> float:
    return collision_probability(u, w) ** k


def expected_recall(u: float, k: int, tables: int, w: float = 4.0) -> float:
    return 1 - (1 - bucket_probability(u, k, w)) ** tables


def tables_for_recall(k: int, u: float = 1.0, recall: float = 0.9, w: float = 4.0) -> int:
    p = bucket_probability(u, k, w)
    return 1 if p >= 1 else max(1, math.ceil(math.log(1 - recall) / math.log1p(-p) - 1e-12))


def pairing_recall(u: float, k: int, m: int, w: float = 4.0) -> float:
    """Chance that at least two of m half-keys agree."""
    s = collision_probability(u, w) ** (k / 2)
    return 1 - (1 - s) ** m - m * s * (1 - s) ** (m - 1)


def halves_for_recall(k: int, u: float = 1.0, recall: float = 0.9, w: float = 4.0) -> int:
    m = 2
    while pairing_recall(u, k, m, w) < recall:
        m += 1
    return m


def theoretical_density(d: int, eps: float = 0.5, delta: float = 0.1, const: float = 1.0) -> float:
    return min(1.0, const * math.log(1 / delta) / eps**2 * math.log(d / delta) / d)


def densification_bound(d: int, delta: float = 0.01, const: float = 2.0) -> float:
    """The largest coordinate of a rotated unit vector is at most this, with probability 1 - delta."""
    return math.sqrt(const * math.log(2 * d / delta) / d)


def sparse_bounds(u: float, k: int, eps: float, delta: float, w: float = 4.0) -> tuple[float, float]:
    """Bounds of a bucket's collision rate for the rotation with a sparse projection."""
    slack = (k + 1) * delta
    return max(0.0, bucket_probability((1 + eps) * u, k, w) - slack), min(1.0, bucket_probability((1 - eps) * u, k, w) + slack)


def coherence_theory(d: int, delta: float = 0.01, const: float = 1.0) -> float:
    c = const * math.log(d) / d
    return math.sqrt(2 * c * math.log(d / delta))


def row_coherence(x: np.ndarray, y: np.ndarray) -> float:
    """max over i <> j of |sum_l H[i,l] H[j,l] x_l y_l|. As rows multiply to rows, one transform of x * y has them all."""
    return float(np.abs(hadamard((x * y)[None, :])[0, 1:]).max()) if len(x) > 1 else 0.0


def double_bounds(u: float, k: int, gamma: float, delta: float, w: float = 4.0) -> tuple[float, float] | None:
    """Bounds of a bucket's collision rate for the double transform; None outside the domain 2 k gamma < 1, (1 + k gamma)^k < 2.

    The covariance of k outputs is u^2 (I + E) with E of norm at most k gamma, so densities lie between those of two scaled
    independent Gaussians.
    """
    e = k * gamma
    if 2 * e >= 1 or (1 + e) ** k >= 2:
        return None
    wide, narrow = u * math.sqrt((1 - e) / (1 - 2 * e)), u * math.sqrt(1 - e)
    upper = ((1 - e) / (1 - 2 * e)) ** (k / 2) / math.sqrt(2 - (1 + e) ** k)
    lower = ((1 - e) / (1 + e)) ** (k / 2)
    return max(0.0, lower * bucket_probability(narrow, k, w) - 2 * delta), min(1.0, upper * bucket_probability(wide, k, w) + 2 * delta)


def projection_covariance(z: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Covariance, over the Gaussian diagonal, of chosen outputs of the double transform of z: sum_l H[i,l] H[j,l] z_l^2."""
    spectrum = hadamard((z * z)[None, :])[0]
    return spectrum[np.bitwise_xor.outer(rows, rows)]


def joint_collision(z: np.ndarray, rows: np.ndarray, w: float, trials: int, seed: int = 1) -> float:
    """Monte Carlo of the chance that all chosen outputs of a difference z stay within their cells."""
    rng = np.random.default_rng(seed)
    signs = np.stack([1.0 - 2.0 * (np.bitwise_count(np.int64(r) & np.arange(len(z))) & 1) for r in rows])
    moved = (rng.standard_normal((trials, len(z))) * z) @ signs.T
    at = rng.random((trials, len(rows))) * w
    return float(np.mean(np.all(np.floor((moved + at) / w) == 0, axis=1)))


def angle_agreement(theta: float) -> float:
    return 1 - theta / math.pi


def angle_signs(eps: float, const: float = 1.0) -> int:
    """Signs needed to know an angle to eps of its range."""
    return math.ceil(const / eps**2)


def hash_ops(params: LshParams) -> float:
    """Multiplications and additions to hash one vector."""
    d, lg = params.padded, max(1, params.padded.bit_length() - 1)
    if params.family in ("dense_gaussian", "sign_dense", "cauchy"):
        return float(params.dim * params.n_codes)
    if params.family.endswith("sparse_hadamard"):
        return d * lg + params.density * d * params.n_codes
    return float(params.turns * 2 * d * lg + params.n_codes)


def filter_ops(candidates: float, dim: int) -> float:
    return candidates * dim


def initial_params(params: LshParams, recall: float = 0.9) -> LshParams:
    """The least number of tables, or half-keys, that theory asks for at this k."""
    if params.scheme == "independent":
        return params.with_(tables=tables_for_recall(params.k, 1.0, recall, params.w))
    return params.with_(m=halves_for_recall(params.k, 1.0, recall, params.w))
