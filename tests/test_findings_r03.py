"""The report's searches at size: vectors that cross in one piece, one pass for all radii, pairs compared where many agree."""

import numpy as np
import pytest
from conftest import SMALL

from vecbucket.functions import families
from vecbucket.operators import search
from vecbucket.operators.encode import encode
from vecbucket.plans import analysis, experiments
from vecbucket.plans.methods import COMPARED, compared, parts
from vecbucket.sources.vectors import packed, to_matrix


def test_packed_vectors_are_the_same(spark):
    rows = [(1, [0.0, 3.0, 255.0]), (2, [0.5, -1.0, 1e300]), (3, [1.0, None, 2.0]), (4, [1.0, float("nan"), 2.0]), (5, [1.0, 2.0]), (6, None), (None, [1.0, 2.0, 3.0]), (7, [256.0, 0.0, 1.0]), (8, [7.0, 8.0, 9.0])]
    got = packed(spark.createDataFrame(rows, "id long, vec array<double>").coalesce(1), 3).orderBy("id").toArrow()
    assert got.column("id").to_pylist() == [1, 2, 7, 8] and [len(v) for v in got.column("vec").to_pylist()] == [3, 24, 24, 3]
    want = [rows[i][1] for i in (0, 1, 7, 8)]
    column = got.column("vec").combine_chunks()
    assert to_matrix(column, 3).tolist() == want
    for at in range(4):
        for n in range(5 - at):
            assert to_matrix(column.slice(at, n), 3).tolist() == want[at : at + n]


def test_report_reads_packed_vectors(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(experiments, "compare", lambda q, p, workload, *a: asked.append((q, p)) or spark.createDataFrame([(workload,)], "workload string"))
    analysis.report(spark, SMALL, ("digits",), (7,))
    (q, p), dim = asked[0], 784
    assert p.schema["vec"].dataType.simpleString() == "binary" and p.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism
    both = dict(zip(*(c.to_pylist() if i == 0 else to_matrix(c.combine_chunks(), dim).tolist() for i, c in enumerate(p.toArrow().columns))))
    assert both == {r.id: r.vec for r in analysis.vectors(spark, SMALL, "digits").collect()} and q.count() == sum(i % 100 == 0 for i in both)


def test_packed_and_plain_vectors_give_the_same_grid(spark):
    q, p = parts(spark, SMALL, "image")
    thin = packed(p, 64), packed(q.toDF("id", "vec"), 64).toDF("qid", "qvec")
    radii = experiments.calibrate(q, p, 64, (3, 10))
    assert experiments.calibrate(thin[1], thin[0], 64, (3, 10)) == radii
    bases = {name: compared("image", name, scheme="pairing") for name in COMPARED}
    pairs = [(k, m) for k in (4, 16) for m in (5, 20)]
    one, two = (sorted(experiments.grid(a, b, "image", bases, radii, pairs).collect()) for a, b in ((q, p), (thin[1], thin[0])))
    assert len(one) == 32 and one == two


def test_all_radii_are_timed_in_one_pass_and_wider_keys_in_one_job(spark, monkeypatch):
    q, p = (side.persist() for side in parts(spark, SMALL, "image"))
    calls, timed = [], experiments.time_schemes
    monkeypatch.setattr(experiments, "time_schemes", lambda *a: calls.append(a[2]) or timed(*a))
    bases = {name: compared("image", name, scheme="pairing") for name in ("dense", "double")}
    got = experiments.compare(q, p, "image", bases, (3, 10), repeats=1).collect()
    assert len(calls) == 1 and len(calls[0]) == 8 and len(got) == 4


@pytest.mark.parametrize("kinds", [2, 9, 4000])
def test_pairs_are_the_same_listed_and_compared(kinds, monkeypatch):
    rng = np.random.default_rng(kinds)
    q, x = (rng.integers(0, kinds, (n, 7)).astype(np.uint64) for n in (40, 300))
    x[:40] = q
    index = search.in_order(x, compared("image", "dense", scheme="pairing", m=7))
    agree = (q[:, None] == x[None]).sum(axis=2)
    for need in (1, 2):
        want = list(zip(*np.nonzero(agree >= need)))
        for listed, cells in ((2.0, 1 << 18), (-1.0, 1 << 18), (-1.0, 64)):
            monkeypatch.setattr(search, "LISTED", listed)
            monkeypatch.setattr(search, "CACHED_CELLS", cells)
            got = [(i, j) for a, b in search.shared_pairs(q, index, len(x), need) for i, j in zip(a, b)]
            assert got == want


def test_pairs_of_long_vectors_are_measured_in_small_pieces(monkeypatch):
    seen, rng = [], np.random.default_rng(0)
    x, q = rng.standard_normal((30, 5408)), rng.standard_normal((9, 5408))
    i, j = rng.integers(0, 30, 500), rng.integers(0, 9, 500)
    take = np.take
    monkeypatch.setattr(np, "take", lambda a, at, **k: seen.append(len(at) * a.shape[1] * 8) or take(a, at, **k))
    dist = search._measured(x, q, i, j, None)[2]
    assert np.array_equal(dist, np.sqrt(((x[i] - q[j]) ** 2).sum(axis=1))) and 0 < max(seen) <= search.PAIR_BYTES


def test_caches_hold_one_entry_for_all_radii():
    families.projector.cache_clear()
    x = np.random.default_rng(1).standard_normal((3, 64))
    for radius in (1.0, 2.0, 3.0):
        families.codes(x, compared("image", "sparse_q50").with_(radius=radius))
    assert families.projector.cache_info().currsize == 1


def test_whole_searches_take_packed_vectors(spark):
    q, p = parts(spark, SMALL, "image")
    thin = packed(p, 64), packed(q.toDF("id", "vec"), 64).toDF("qid", "qvec")
    params = compared("image", "double", scheme="pairing", k=8, m=6)
    one, two = (sorted(search.broadcast_scan(a, b, params, params.radius).collect()) for a, b in ((q, p), (thin[1], thin[0])))
    assert one == two != []
    one, two = ({r.id: r.codes for r in encode(a, params).collect()} for a in (p, thin[0]))
    assert one == two != {}


def test_whole_searches_are_timed_on_the_vectors_of_the_report(spark, monkeypatch):
    asked, base = [], {"workload": "image", "family": "dense", "target": 10, "k": 8, "m": 6, "radius": 1.2, "recall": 0.9}
    monkeypatch.setattr(analysis, "report", lambda *a: spark.createDataFrame([base]))
    monkeypatch.setattr(search, "broadcast_scan", lambda q, p, *a: asked.append(p) or q)
    analysis.timed(spark, SMALL, ("image",))
    again = analysis.searched(spark, SMALL, "image", pack=True)[1]
    assert asked[0].inputFiles() == again.inputFiles() and again.schema["vec"].dataType.simpleString() == "binary"
