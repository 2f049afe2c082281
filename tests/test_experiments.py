"""The comparison on whole workloads, held against searches, brute force and the grid written in expressions."""

from __future__ import annotations

import pytest
from vecbucket.functions import theory
from vecbucket.operators import metrics, search
from vecbucket.plans import experiments, tuning
from vecbucket.plans.methods import COMPARED, compared, parts

from conftest import SMALL

BASES = {name: compared("image", name, scheme="pairing") for name in COMPARED}


def test_radii_have_the_wanted_number_of_neighbours(spark):
    q, p = parts(spark, SMALL, "image")
    radii = experiments.calibrate(q, p, 64, (3, 10))
    assert {t: round(r, 9) for t, r in radii.items()} == {r.target: round(r.radius, 9) for r in tuning.calibrate_radius(q, p, 64, (3, 10)).collect()}
    for target, radius in radii.items():
        assert search.brute_force(q, p, radius, 64).count() == target * q.count()


def test_radii_of_few_points(spark):
    q, p = parts(spark, SMALL, "image")
    assert experiments.calibrate(q.limit(0), p, 64) == {}
    assert experiments.calibrate(q.limit(2), p.limit(0), 64) == {}
    one = experiments.calibrate(q.limit(2), p.limit(1), 64, (1, 50))
    assert one[1] <= one[50]


@pytest.mark.parametrize("name", list(COMPARED))
def test_grid_equals_searches(spark, name):
    q, p = parts(spark, SMALL, "image")
    q, p, radius = q.limit(20).persist(), p.persist(), 1.25
    truth = search.brute_force(q, p, radius, 64).persist()
    cells = {(r.k, r.m): r for r in experiments.grid(q, p, "image", {name: BASES[name]}, {10: radius}, [(k, m) for k in (4, 8) for m in (5, 12, 40)]).collect()}
    for (k, m), cell in cells.items():
        params = BASES[name].with_(k=k, m=m, radius=radius)
        found = search.range_search(q, p, params, radius, "broadcast_scan")
        want = metrics.macro_recall(found, truth).first()
        n = search.broadcast_scan(q, p, params, None).count()
        assert cell.recall == pytest.approx(want.macro_recall) and cell.micro_recall == pytest.approx(want.micro_recall)
        assert cell.candidates == pytest.approx(n / 20) and cell.hash_ops == theory.hash_ops(params)
    assert len(cells) == 6


def test_grid_equals_grid_in_expressions(spark):
    q, p = parts(spark, SMALL, "user_series")
    base = compared("user_series", "dense", scheme="pairing")
    one = {(r.k, r.m): (round(r.candidates, 6), r.recall) for r in experiments.grid(q, p, "user_series", {"dense": base}, {10: base.radius}, [(k, m) for k in (4, 6) for m in (6, 10)]).collect()}
    two = {(r.k, r.m): (round(r.candidates, 6), r.recall) for r in tuning.evaluate_grid(q, p, base, base.radius, (4, 6), (6, 10)).collect()}
    assert one == two


def test_grid_without_rows(spark):
    q, p = parts(spark, SMALL, "image")
    assert experiments.grid(q.limit(0), p, "image", BASES, {10: 1.2}, [(4, 5)]).count() == 0
    assert experiments.grid(q, p.limit(0), "image", BASES, {10: 1.2}, [(4, 5)]).count() == 0


def test_choice_prefers_cheap_schemes_that_reach_the_recall(spark):
    names = "workload string, family string, target int, k int, m int, recall double, ops double"
    cells = spark.createDataFrame([("w", "a", 10, 4, 5, 0.95, 9.0), ("w", "a", 10, 8, 5, 0.9, 7.0), ("w", "a", 10, 12, 5, 0.8, 1.0), ("w", "b", 10, 4, 5, 0.3, 1.0), ("w", "b", 10, 4, 6, 0.4, 2.0), ("w", "c", 10, 4, 5, None, 1.0)], names)
    assert {r.family: (r.k, r.m) for r in experiments.choose(cells).collect()} == {"a": (8, 5), "b": (4, 6), "c": (4, 5)}


def test_double_transform_needs_fewest_operations_on_wide_vectors(spark):
    """The published order: at the target recall the double transform is cheaper than dense hashing, by more tables of longer keys."""
    q, p = parts(spark, "/root/testdata/sf0.01", "digits")
    radii = experiments.calibrate(q, p, 784)
    bases = {name: compared("digits", name, scheme="pairing") for name in ("dense", "double")}
    best = {(r.target, r.family): r for r in experiments.choose(experiments.grid(q, p, "digits", bases, radii)).collect()}
    for target in radii:
        dense, double = best[target, "dense"], best[target, "double"]
        assert dense.recall >= 0.9 and double.recall >= 0.9
        assert double.ops < 0.85 * dense.ops and double.hash_ops < dense.hash_ops
        assert double.tables > dense.tables and double.k > dense.k


def test_measures_move_with_the_parameters(spark):
    """Longer keys lose recall and candidates, more half-keys gain both; recall at least about what theory gives a pair at the radius."""
    q, p = parts(spark, "/root/testdata/sf0.01", "digits")
    radii = experiments.calibrate(q, p, 784, (10,))
    bases = {name: compared("digits", name, scheme="pairing") for name in COMPARED}
    cells = {(r.family, r.k, r.m): r for r in experiments.grid(q, p, "digits", bases, radii, [(k, m) for k in (8, 16) for m in (6, 12, 24)]).collect()}
    for name in COMPARED:
        for k in (8, 16):
            some = [cells[name, k, m] for m in (6, 12, 24)]
            assert all(a.recall <= b.recall and a.candidates <= b.candidates for a, b in zip(some, some[1:]))
        for m in (6, 12, 24):
            assert cells[name, 16, m].recall <= cells[name, 8, m].recall + 0.05 and cells[name, 16, m].candidates < cells[name, 8, m].candidates
            assert cells[name, 16, m].recall > theory.pairing_recall(1.0, 16, m) - 0.1


def test_report_times_queries_against_a_built_index(spark):
    q, p = (side.persist() for side in parts(spark, SMALL, "image"))
    got = experiments.compare(q, p, "image", {name: BASES[name] for name in ("dense", "double")}, (3, 10)).collect()
    assert {(r.family, r.target) for r in got} == {(f, t) for f in ("dense", "double") for t in (3, 10)}
    for r in got:
        assert r.query_s == pytest.approx(r.encode_s + r.probe_s + r.filter_s) and min(r.build_s, r.encode_s, r.probe_s, r.filter_s) > 0
        params = BASES[r.family].with_(scheme="pairing", k=r.k, m=r.m, radius=r.radius)
        times = experiments.time_schemes(q, p.repartition(3), [params], 1).collect()
        assert sum(t.points for t in times) == p.count() and sum(t.found for t in times) == search.broadcast_scan(q, p, params, r.radius).count()
        assert sum(t.candidates for t in times) == search.broadcast_scan(q, p, params, None).count() == round(r.candidates * q.count())


def test_work_follows_candidates():
    """Pairs are listed where keys agree, not for all points and queries."""
    import numpy as np

    params = BASES["double"].with_(k=8, m=6)
    rng = np.random.default_rng(0)
    q, x = rng.standard_normal((400, 64)) * 50, rng.standard_normal((3000, 64)) * 50
    x[:20] = q[:20]
    tiles = list(search.shared_pairs(search.group_keys(search.families.codes(x, params), params), search.sorted_keys(q, params), len(q), 2))
    pairs = {(i, j) for a, b in tiles for i, j in zip(a.tolist(), b.tolist())}
    assert {(i, i) for i in range(20)} <= pairs and len(pairs) < 40


def test_grid_starts_from_theory():
    pairs = experiments.theory_pairs(BASES["dense"])
    for k in (4, 12, 24):
        assert (k, theory.halves_for_recall(k)) in pairs
