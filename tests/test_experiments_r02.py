"""The experiments on their permitted queries: every row whose id is divisible by 100, against all rows."""

import hashlib
from collections import Counter

import numpy as np
import pytest
from conftest import SMALL

from vecbucket.functions import families
from vecbucket.operators import search
from vecbucket.plans import analysis, experiments
from vecbucket.plans.methods import COMPARED, compared, parts
from vecbucket.sources import workloads

SF = "/root/testdata/sf0.01"


def test_queries_are_the_hundredths_against_all_rows(spark):
    q, p = analysis.searched(spark, SF, "image")
    ids = sorted(r.id for r in p.select("id").collect())
    assert ids == sorted(r.id for r in workloads.image(spark, SF).select("id").collect())
    assert sorted(r.qid for r in q.select("qid").collect()) == [i for i in ids if i % 100 == 0] != []


def test_a_query_is_not_its_own_neighbour(spark):
    """Radii, true neighbours and candidates over all rows, held against a search that lists pairs."""
    q, p = analysis.searched(spark, SF, "image")
    radii = experiments.calibrate(q, p, 64, (3, 10))
    for target, radius in radii.items():
        assert search.brute_force(q, p, radius, 64).where("qid <> id").count() == target * q.count()
    base = compared("image", "double", scheme="pairing")
    cells = experiments.grid(q, p, "image", {"double": base}, radii, [(k, m) for k in (4, 16) for m in (5, 20)]).collect()
    assert len(cells) == 8
    for c in cells:
        params = base.with_(k=c.k, m=c.m, radius=c.radius)
        found = search.broadcast_scan(q, p, params, None).where("qid <> id")
        assert round(c.candidates * q.count()) == found.count()
        assert round(c.micro_recall * c.target * q.count()) == found.where(f"dist <= {c.radius!r}").count()


@pytest.mark.parametrize("kinds", [2, 40, 3000])
def test_candidates_are_counted_alike_by_listing_and_by_comparing(kinds):
    rng = np.random.default_rng(kinds)
    q, x = (rng.integers(0, kinds, (n, 9)).astype(np.uint64) for n in (70, 500))
    x[:70] = q
    known = experiments.Keyed(q)
    mine = known.look_up(x)
    agree = np.cumsum(x[:, None] == q[None], axis=2)
    want = [int((agree[:, :, m - 1] >= 2).sum()) for m in range(1, 10)]
    sizes = [np.concatenate([[0], np.bincount(b)[1:]]) for b in known.places]
    assert list(known._listed(mine, sizes)) == want
    assert list(known._compared(mine, list(range(1, 10)))) == want
    assert list(known.candidates(mine, [2, 5, 9])) == [want[1], want[4], want[8]]
    i, j = np.array([0, 3, 400]), np.array([0, 5, 69])
    assert np.array_equal(known.hits(mine, i, j).T, agree[i, j])


def test_matrices_are_drawn_once_for_all_tiles(monkeypatch):
    """As many schemes as the comparison has: they were drawn anew for every tile, as more maps than the cache holds took turns."""
    bases = [compared("image", name, scheme="pairing") for name in COMPARED]
    schemes = [params for base in bases for params, _ in experiments._draws(base, experiments.theory_pairs(base))]
    assert len(schemes) > 16
    project, x = families.together(schemes), np.random.default_rng(1).standard_normal((7, 64))
    for made in ("dense_gaussian_matrix", "sparse_gaussian_matrix", "gaussian_diagonal", "random_permutation", "coordinate_groups"):
        monkeypatch.setattr(families.rnd, made, lambda *a: pytest.fail("drawn again"))
    first, second = list(project(x)), list(project(x))
    monkeypatch.undo()
    for params, a, b in zip(schemes, first, second):
        assert np.allclose(a, families.projections(x, params), atol=1e-12) and np.array_equal(a, b)


@pytest.mark.parametrize("size,dim", [(3, 784), (4, 50)])
def test_ngram_counts_of_odd_texts(spark, size, dim):
    texts = ["", "ab", None, "Straße \U0001f600 straße \U0001f600", "x" * 300, "ab" * 400, "".join(chr(0x4E00 + i % 3000) for i in range(7000))]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.id: r.vec for r in workloads.ngram_counts(docs, size, dim).collect()}
    for i, text in enumerate(texts):
        low, want = (text or "").lower(), np.zeros(dim)
        for gram, n in Counter(low[a : a + size] for a in range(len(low) - size + 1)).items():
            want[int(hashlib.md5(gram.encode()).hexdigest()[:8], 16) % dim] += n
        assert np.array_equal(got[i], np.minimum(want, 255))


def test_variants_are_searched_by_the_same_queries(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(analysis, "VARIANTS", {n: analysis.VARIANTS[n] for n in ("dense", "double_four_rotations")})
    monkeypatch.setattr(experiments, "theory_pairs", lambda base, ks=(): [(4, 6)])
    monkeypatch.setattr(experiments, "calibrate", lambda q, p, *a: asked.append((q, p)) or {10: 20.0})
    rows = analysis.CATALOG["variant_comparison"][0](spark, SMALL).collect()
    assert {r.family for r in rows} == {"dense", "double_four_rotations"}
    q, p = asked[0]
    assert {r.qid % 100 for r in q.collect()} == {0} and p.count() == workloads.digits(spark, SMALL).count()


def test_timing_takes_queries_in_blocks_and_points_in_shards(spark, monkeypatch):
    """More queries than one broadcast holds raised an error, and a partition was one shard however large."""
    q, p = (side.persist() for side in parts(spark, SMALL, "image"))
    params = compared("image", "double", scheme="pairing", k=8, m=6)
    monkeypatch.setattr(search, "BROADCAST_BYTES", 20 * 8 * 64)
    monkeypatch.setattr(experiments, "SHARD_BYTES", 100 * 8 * 64)
    times = experiments.time_schemes(q, p.repartition(2), [params], 1).collect()
    blocks = {t.block for t in times}
    assert len(blocks) > 1 and max(t.points for t in times) <= 100
    assert sum(t.points for t in times) == len(blocks) * p.count()
    assert sum(t.candidates for t in times) == search.broadcast_scan(q, p, params, None).count()


def test_pieces_of_long_vectors_are_bounded(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(experiments, "TILE_BYTES", 10 * 8 * 64)
    x = np.arange(35.0 * 64).reshape(35, 64)
    batch = pa.record_batch([pa.array(range(35)), pa.array(list(x))], ["id", "vec"])
    pieces = list(experiments._named_tiles([batch], 1))
    assert [len(t) for _, t in pieces] == [10, 10, 10, 5] and np.array_equal(np.concatenate([t for _, t in pieces]), x)
    assert [i for ids, _ in pieces for i in ids.to_pylist()] == list(range(35))


def test_report_is_searched_by_the_hundredths(spark, monkeypatch):
    asked = {}
    monkeypatch.setattr(experiments, "compare", lambda q, p, workload, *a: asked.update({workload: (q, p)}) or spark.createDataFrame([(workload,)], "workload string"))
    assert {r.workload for r in analysis.report(spark, SMALL, ("image", "proteins"), (10,)).collect()} == {"image", "proteins"}
    for workload, (q, p) in asked.items():
        assert p.count() == analysis.vectors(spark, SMALL, workload).count() and {r.qid % 100 for r in q.collect()} <= {0}


def test_whole_searches_are_timed_with_the_hundredths(spark, monkeypatch):
    asked = []
    base = {"workload": "image", "family": "dense", "target": 10, "k": 8, "m": 6, "radius": 1.2, "recall": 0.9}
    monkeypatch.setattr(analysis, "report", lambda *a: spark.createDataFrame([base]))
    monkeypatch.setattr(search, "broadcast_scan", lambda q, p, *a: asked.append((q, p)) or q)
    assert [r.family for r in analysis.timed(spark, SMALL, ("image",)).collect()] == ["dense"]
    assert len(asked) == 3 and {r.qid % 100 for r in asked[0][0].collect()} == {0}
    assert asked[0][1].count() == analysis.vectors(spark, SMALL, "image").count()
