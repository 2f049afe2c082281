"""Hash families: batches of vectors to batches of integer codes.

Every family is a linear map followed by rounding (Euclidean) or signs (angles). What differs is how the map is computed:
one dense product, a Hadamard rotation with a sparse product, or two Hadamard transforms around a Gaussian diagonal, whose
outputs are sampled.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator, Sequence
from functools import lru_cache

import numpy as np

from vecbucket.functions import randomness as rnd
from vecbucket.functions.hadamard import hadamard, hadamard_rows
from vecbucket.params import LshParams


def pad(batch: np.ndarray, to: int) -> np.ndarray:
    n, d = batch.shape
    return batch if d == to else np.concatenate([batch, np.zeros((n, to - d))], axis=1)


def precondition(batch: np.ndarray, seed: int, number: int = 0) -> np.ndarray:
    """Random signs and a normalised Hadamard transform: a rotation that spreads every vector over its coordinates."""
    return hadamard(batch * rnd.random_signs(seed, batch.shape[1], number), normalised=True)


def _base(params: LshParams) -> str:
    return {"sign_dense": "dense_gaussian", "sign_sparse_hadamard": "sparse_hadamard", "sign_double_hadamard": "double_hadamard"}.get(params.family, params.family)


@lru_cache(maxsize=16)
def projector(params: LshParams) -> Callable[[np.ndarray], np.ndarray]:
    """The linear map to the values that are rounded, one column a code. Built once per process and parameters."""
    d, base = params.padded, _base(params)
    if base in ("dense_gaussian", "cauchy"):
        make = rnd.dense_gaussian_matrix if base == "dense_gaussian" else rnd.cauchy_matrix
        across = np.concatenate([make(params.seed, params.width, params.dim, g) for g in range(params.groups)]).T.copy()
        return lambda x: x @ across
    if base == "sparse_hadamard":
        across = sparse_across(params)
        if params.density <= SPARSE_BELOW:
            return sparse_product(across, params)
        return lambda x: precondition(pad(x, d), params.seed) @ across
    _, place = sampled(params)
    coordinates = double_coordinates(params)
    return lambda x: coordinates(x)[:, place]


def sparse_across(params: LshParams) -> np.ndarray:
    return np.concatenate([rnd.sparse_gaussian_matrix(params.seed, params.width, params.padded, params.density, g) for g in range(params.groups)]).T.copy()


#: At this density and below, products skip the zeros of the projection; above it BLAS on all entries is faster.
SPARSE_BELOW = 0.05


def sparse_product(across: np.ndarray, params: LshParams) -> Callable[[np.ndarray], np.ndarray]:
    """The product with a sparse matrix by its non-zero entries alone, sorted by column: gather, scale, sum by column."""
    column, row = np.nonzero(across.T)
    value = across[row, column]
    used, first = np.unique(column, return_index=True)

    def values(x: np.ndarray) -> np.ndarray:
        rotated = precondition(pad(x, params.padded), params.seed)
        out, step = np.zeros((len(x), across.shape[1])), max(1, (1 << 22) // max(1, len(row)))
        if len(row):
            for i in range(0, len(x), step):
                out[i : i + step, used] = np.add.reduceat(rotated[i : i + step][:, row] * value, first, axis=1)
        return out

    return values


@lru_cache(maxsize=16)
def sampled(params: LshParams) -> tuple[np.ndarray, np.ndarray]:
    """The coordinates that any code of the double transform uses, and each code's place among them."""
    chosen = rnd.coordinate_groups(params.seed, params.groups, params.width, params.padded, params.turns, params.reuse).reshape(-1)
    return np.unique(chosen, return_inverse=True)


@lru_cache(maxsize=16)
def double_coordinates(params: LshParams) -> Callable[[np.ndarray], np.ndarray]:
    """The used coordinates of the double transform, before rounding."""
    d, (used, _) = params.padded, sampled(params)
    steps = []
    for t in range(params.turns):
        order = rnd.random_permutation(params.seed, d, t) if params.permute else np.arange(d)
        steps.append((order, rnd.gaussian_diagonal(params.seed, d, t), used[used // d == t] - t * d, np.flatnonzero(used // d == t)))

    def values(x: np.ndarray) -> np.ndarray:
        x = pad(x, d)
        out = np.empty((len(x), len(used)))
        for t, (order, diagonal, wanted, at) in enumerate(steps):
            mid = precondition(x, params.seed, t)[:, order] * diagonal
            out[:, at] = hadamard_rows(mid, wanted) if len(wanted) * 16 <= d else hadamard(mid)[:, wanted]
        return out

    return values


@lru_cache(maxsize=16)
def code_offsets(params: LshParams) -> np.ndarray:
    """One offset a code; codes that share a coordinate of the double transform share its offset."""
    if params.is_sign:
        return np.zeros(params.n_codes)
    if _base(params) == "double_hadamard":
        d = params.padded
        whole = rnd.offsets(params.seed, d * params.turns, params.w)
        return whole[rnd.coordinate_groups(params.seed, params.groups, params.width, d, params.turns, params.reuse).reshape(-1)]
    return np.concatenate([rnd.offsets(params.seed, params.width, params.w, g) for g in range(params.groups)])


def projections(batch: np.ndarray, params: LshParams) -> np.ndarray:
    """The values before rounding, of vectors in units of the radius."""
    return projector(_unscaled(params))(np.asarray(batch, np.float64) / params.radius)


def _unscaled(params: LshParams) -> LshParams:
    """What is kept in the caches above is the same at every radius."""
    return params.with_(radius=1.0)


def together(schemes: Sequence[LshParams]) -> Callable[[np.ndarray], Iterator[np.ndarray]]:
    """`projections` of the same vectors under many schemes in turn. Matrices and permutations are made once, here, and rotations that
    schemes share are computed once a batch. `spent` gets the seconds that each scheme takes, shared rotations counted for each."""

    def rotation(params: LshParams) -> Callable[[np.ndarray], np.ndarray]:
        return lambda x: precondition(pad(x, params.padded), params.seed)

    def turn(params: LshParams, t: int) -> Callable[[np.ndarray], np.ndarray]:
        order = rnd.random_permutation(params.seed, params.padded, t) if params.permute else np.arange(params.padded)
        diagonal = rnd.gaussian_diagonal(params.seed, params.padded, t)
        return lambda x: hadamard(precondition(pad(x, params.padded), params.seed, t)[:, order] * diagonal)

    shared: dict[tuple, Callable[[np.ndarray], np.ndarray]] = {}
    steps = []
    for params in schemes:
        base, whole = _base(params), (params.seed, params.padded, params.radius)
        if base == "sparse_hadamard" and params.density > SPARSE_BELOW:
            shared.setdefault(("rotation", *whole), rotation(params))
            across = sparse_across(params)
            steps.append((params.radius, [("rotation", *whole)], lambda parts, across=across: parts[0] @ across))
        elif base == "double_hadamard":
            names = [("turn", *whole, params.permute, t) for t in range(params.turns)]
            for t, name in enumerate(names):
                shared.setdefault(name, turn(params, t))
            used, place = sampled(params)
            at = [(t, np.flatnonzero(used[place] // params.padded == t)) for t in range(params.turns)]
            chosen = [(t, to, used[place][to] - t * params.padded) for t, to in at]

            def pick(parts, chosen=chosen, n=params.n_codes):
                out = np.empty((len(parts[0]), n))
                for t, to, wanted in chosen:
                    out[:, to] = parts[t][:, wanted]
                return out

            steps.append((params.radius, names, pick))
        else:
            steps.append((params.radius, [], lambda parts, scaled=projector.__wrapped__(params): scaled(parts)))

    def values(batch: np.ndarray, spent: list[float] | None = None) -> Iterator[np.ndarray]:
        batch, made, took = np.asarray(batch, np.float64), {}, {}
        for radius, names, last in steps:
            for name in names:
                if name not in made:
                    start = time.perf_counter()
                    made[name] = shared[name](batch / radius)
                    took[name] = time.perf_counter() - start
            start = time.perf_counter()
            out = last([made[name] for name in names] if names else batch / radius)
            if spent is not None:
                spent.append(time.perf_counter() - start + sum(took[name] for name in names))
            yield out

    return values


def _rounded(values: np.ndarray, at: np.ndarray, params: LshParams) -> np.ndarray:
    if params.is_sign:
        return (values >= 0).astype(np.int32)
    values += at
    values /= params.w
    return np.floor(values, out=values).astype(np.int32)


def codes(batch: np.ndarray, params: LshParams) -> np.ndarray:
    """Integer codes; a sign is 1 for a value of zero or more, else 0. Outputs of the double transform are rounded once each,
    then sampled as integers."""
    x, params = np.asarray(batch, np.float64) / params.radius, _unscaled(params)
    if _base(params) != "double_hadamard":
        return _rounded(projector(params)(x), code_offsets(params), params)
    used, place = sampled(params)
    at = np.zeros(len(used)) if params.is_sign else rnd.offsets(params.seed, params.padded * params.turns, params.w)[used]
    return np.take(_rounded(double_coordinates(params)(x), at, params), place, axis=1)


def codes_at(values: np.ndarray, params: LshParams) -> np.ndarray:
    """The codes at the radius of `params` from the projections at radius 1."""
    return _rounded(values / params.radius, code_offsets(_unscaled(params)), params)


def shake(batch: np.ndarray, ids: np.ndarray, sigma: float, seed: int) -> np.ndarray:
    """Add small normal noise that depends on the row's id alone; it keeps near-zero angles from degenerate signs.

    A counter-based generator by hashing (seed, id, component): two uniform numbers a component, turned to a normal one.
    """
    n, d = batch.shape
    with np.errstate(over="ignore"):
        at = ids.astype(np.int64).view(np.uint64)[:, None] * np.uint64(0xD6E8FEB86659FD93) + np.arange(2 * d, dtype=np.uint64)[None, :] * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed & 0xFFFFFFFF)
        for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            at = (at ^ (at >> np.uint64(shift))) * np.uint64(times)
        even = ((at ^ (at >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / (1 << 53)
    return batch + sigma * np.sqrt(-2 * np.log(1 - even[:, :d])) * np.cos(2 * np.pi * even[:, d:])
