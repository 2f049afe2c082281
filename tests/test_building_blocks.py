import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from vecbucket.functions import families, theory
from vecbucket.functions import randomness as rnd
from vecbucket.functions.hadamard import hadamard, hadamard_butterfly, hadamard_entry, hadamard_matrix, hadamard_row, hadamard_rows
from vecbucket.params import LshParams
from vecbucket.plans.duck import effective_matrix


def test_hadamard_worked_example():
    assert hadamard(np.array([[1.0, 2, 3, 4]])).tolist() == [[10, -2, -4, 0]]
    assert np.allclose(hadamard(np.array([[1.0, 2, 3, 4]]), normalised=True), [[5, -1, -2, 0]])
    unit = np.zeros((1, 8))
    unit[0, 0] = 1
    assert hadamard(unit).tolist() == [[1] * 8]
    assert hadamard(np.array([[3.0]])).tolist() == [[3.0]]


@pytest.mark.parametrize("d", [1, 2, 4, 8, 64, 256, 1024])
def test_hadamard_forms_agree_and_invert(d):
    x = np.random.default_rng(d).standard_normal((5, d))
    out = hadamard(x)
    assert np.allclose(out, hadamard_butterfly(x))
    assert np.allclose(out, x @ hadamard_matrix(d))
    assert np.allclose(hadamard(out), d * x)
    pick = np.random.default_rng(1).permutation(d)[: max(1, d // 4)]
    assert np.allclose(hadamard_rows(x, pick), out[:, pick])


def test_rows_multiply_to_rows():
    assert (hadamard_row(5, 16) * hadamard_row(12, 16) == hadamard_row(5 ^ 12, 16)).all()
    assert all(hadamard_matrix(8)[i, j] == hadamard_entry(i, j) for i in range(8) for j in range(8))


def test_bad_length_is_rejected():
    with pytest.raises(ValueError):
        hadamard(np.zeros((1, 6)))


def test_random_objects_are_reproducible_and_distinct():
    assert (rnd.random_signs(3, 64) == rnd.random_signs(3, 64)).all()
    assert (rnd.random_signs(3, 64) != rnd.random_signs(4, 64)).any()
    p = rnd.sparse_gaussian_matrix(1, 400, 64, 0.25)
    assert abs((p != 0).mean() - 0.25) < 0.02
    assert abs(p.var() - 1) < 0.05
    groups = rnd.coordinate_groups(1, 4, 8, 64, 1, "disjoint")
    assert len(set(groups.reshape(-1).tolist())) == 32
    assert all(len(set(g.tolist())) == 8 for g in rnd.coordinate_groups(1, 20, 8, 64, 1, "independent"))


def test_collision_probability_values_and_forms():
    for u, p in ((0.5, 0.90026), (1, 0.80053), (2, 0.60955), (3, 0.46518), (4, 0.36875)):
        assert abs(theory.collision_probability(u) - p) < 1e-5
        assert abs(theory.collision_probability_numeric(u) - p) < 1e-5
    assert theory.collision_probability(0) == 1
    assert theory.collision_probability(1e-9) == pytest.approx(1)
    assert [theory.tables_for_recall(k) for k in (4, 8, 12, 16, 20, 24)] == [5, 13, 33, 80, 196, 479]
    assert [theory.halves_for_recall(k) for k in (4, 8, 12, 16, 20, 24)] == [5, 8, 14, 22, 35, 55]


def test_pairing_recall_matches_simulation():
    s = theory.collision_probability(1.0) ** 4
    got = (np.random.default_rng(0).random((20000, 8)) < s).sum(axis=1) >= 2
    assert abs(got.mean() - theory.pairing_recall(1.0, 8, 8)) < 0.012


def test_bounds():
    low, high = theory.sparse_bounds(1.0, 4, 1e-9, 1e-9)
    assert low == pytest.approx(theory.bucket_probability(1, 4), abs=1e-6) and high == pytest.approx(low, abs=1e-6)
    assert theory.double_bounds(1.0, 8, theory.coherence_theory(1 << 22), 0.01) is None
    assert [next(j for j in range(4, 30) if theory.double_bounds(1.0, k, theory.coherence_theory(1 << j), 0.01)) for k in (1, 2, 4, 8, 16)] == [10, 13, 18, 23, 27]
    low, high = theory.double_bounds(1.0, 4, 1e-9, 1e-9)
    assert low == pytest.approx(theory.bucket_probability(1, 4), abs=1e-6) and high == pytest.approx(low, abs=1e-6)


def test_coherence_by_one_transform_equals_all_pairs():
    rng = np.random.default_rng(2)
    x, y = families.precondition(rng.standard_normal((2, 64)), 5)
    h = hadamard_matrix(64)
    brute = max(abs(float((h[i] * x) @ (h[j] * y))) for i in range(64) for j in range(64) if i != j)
    assert theory.row_coherence(x, y) == pytest.approx(brute)


def test_preconditioning_keeps_norms_and_spreads():
    x = np.eye(256)
    out = families.precondition(x, 3)
    assert np.allclose((out**2).sum(axis=1), 1)
    assert np.abs(out).max() <= theory.densification_bound(256)


@pytest.mark.parametrize("family", ["dense_gaussian", "sparse_hadamard", "double_hadamard", "cauchy", "sign_dense", "sign_sparse_hadamard", "sign_double_hadamard"])
def test_fast_maps_equal_the_multiplied_out_matrix(family):
    p = LshParams(family=family, dim=50, k=6, tables=5, radius=2.0)
    x = np.random.default_rng(4).standard_normal((20, 50))
    assert np.allclose(families.projections(x, p), x / 2 @ effective_matrix(p).T)


def test_floor_and_sign_conventions():
    p = LshParams(family="sign_dense", dim=4, k=3, tables=2)
    assert (families.codes(np.zeros((1, 4)), p) == 1).all()
    e = LshParams(family="dense_gaussian", dim=4, k=3, tables=2)
    values = families.projections(np.ones((1, 4)), e) + families.code_offsets(e)
    assert (families.codes(np.ones((1, 4)), e) == np.floor(values / 4)).all()


def test_scaling_by_radius_equals_scaling_w_and_offsets():
    x = np.random.default_rng(4).standard_normal((50, 16))
    p = LshParams(family="dense_gaussian", dim=16, radius=3.0)
    a = families.codes(x, p)
    raw = x @ effective_matrix(p).T
    assert (a == np.floor((raw + 3.0 * families.code_offsets(p)) / 12.0)).mean() > 0.999


@pytest.mark.parametrize("family,tol", [("dense_gaussian", 0.03), ("sparse_hadamard", 0.03), ("double_hadamard", 0.03)])
def test_collision_rate_follows_the_law(family, tol):
    rng = np.random.default_rng(9)
    x = rng.standard_normal((400, 64))
    step = rng.standard_normal((400, 64))
    y = x + step / np.linalg.norm(step, axis=1, keepdims=True)
    rate = np.mean([(families.codes(x, p) == families.codes(y, p)).mean() for p in (LshParams(family=family, dim=64, k=8, tables=8, seed=s) for s in range(12))])
    assert abs(rate - theory.collision_probability(1.0)) < tol


def test_sign_agreement_follows_the_angle():
    rng = np.random.default_rng(9)
    x = rng.standard_normal((300, 64))
    y = x + 0.7 * rng.standard_normal((300, 64))
    theta = np.arccos((x * y).sum(axis=1) / np.linalg.norm(x, axis=1) / np.linalg.norm(y, axis=1))
    for family in ("sign_dense", "sign_sparse_hadamard", "sign_double_hadamard"):
        agree = np.mean([(families.codes(x, p) == families.codes(y, p)).mean(axis=1) for p in (LshParams(family=family, dim=64, k=16, tables=8, seed=s) for s in range(8))], axis=0)
        assert abs((math.pi * (1 - agree) - theta).mean()) < 0.05


def test_operation_counts_favour_the_double_transform_for_many_codes():
    wide = {f: theory.hash_ops(LshParams(family=f, dim=1024, k=16, m=128, scheme="pairing")) for f in ("dense_gaussian", "sparse_hadamard", "double_hadamard")}
    assert wide["double_hadamard"] * 10 < wide["dense_gaussian"]
    assert wide["double_hadamard"] < wide["sparse_hadamard"] < wide["dense_gaussian"]


@pytest.mark.parametrize("bad", [{"k": 7, "scheme": "pairing"}, {"m": 1, "scheme": "pairing"}, {"family": "x"}, {"w": 0}, {"density": 0}, {"radius": -1}, {"dim": 4, "k": 8}])
def test_bad_parameters_are_rejected(bad):
    with pytest.raises(ValueError):
        LshParams(**bad)


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 9), st.integers(0, 1000))
def test_transform_is_linear_and_keeps_energy(lg, seed):
    d = 1 << lg
    x = np.random.default_rng(seed).standard_normal((2, d))
    assert np.allclose(hadamard(x[:1] + x[1:]), hadamard(x[:1]) + hadamard(x[1:]))
    assert np.allclose((hadamard(x, True) ** 2).sum(axis=1), (x**2).sum(axis=1))
