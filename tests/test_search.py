import numpy as np
import pytest
from conftest import SMALL, rows
from pyspark.sql import functions as F

from vecbucket.operators import apps, metrics, search
from vecbucket.operators.encode import encode
from vecbucket.params import LshParams
from vecbucket.plans import tuning
from vecbucket.plans.methods import COMPARED, compared, parts
from vecbucket.sources import files
from vecbucket.sources.vectors import validate_vectors, zscore
from vecbucket.sources.workloads import WORKLOADS

R = WORKLOADS["image"][2]


def vec_table(spark, data):
    return spark.createDataFrame(data, "id long, vec array<double>")


@pytest.mark.parametrize("name", COMPARED)
@pytest.mark.parametrize("scheme", ["independent", "pairing"])
def test_strategies_agree_and_are_exact(spark, name, scheme):
    q, p = parts(spark, SMALL, "image")
    params = compared("image", name, scheme=scheme, k=6, m=5)
    want = {(r.qid, r.id) for r in search.range_search(q, p, params, R, "broadcast_scan").collect()}
    ways = ["shuffle_join", "auto"] + (["pairing_count"] if scheme == "pairing" else [])
    for way in ways:
        assert {(r.qid, r.id) for r in search.range_search(q, p, params, R, way).collect()} == want
    truth = {(r.qid, r.id): r.dist for r in search.range_search(q, p, params, R, "brute_force").collect()}
    assert want <= set(truth)


def test_key_schemes_agree(spark):
    q, p = parts(spark, SMALL, "image")
    params = compared("image", "double", scheme="pairing", k=6, m=5)
    base = rows(search.candidates(q, p, params))
    assert base == rows(search.candidates(q, p, params, ordered=True)) == rows(search.candidates(q, p, params, "first_collision")) == rows(search.candidates(q, p, params, "count"))
    assert rows(search.candidates(q, p, params, key="hash64")) == base


def test_brute_force_against_numpy(spark):
    q, p = parts(spark, SMALL, "image")
    a, b = q.toPandas(), p.toPandas()
    d = np.linalg.norm(np.stack(a.qvec)[:, None] - np.stack(b.vec)[None], axis=2)
    want = {(int(a.qid[i]), int(b.id[j])) for i, j in zip(*np.nonzero(d <= R))}
    assert {(r.qid, r.id) for r in search.brute_force(q, p, R, 64).collect()} == want


def test_codes_do_not_depend_on_partitions(spark):
    q, p = parts(spark, SMALL, "image")
    params = compared("image", "double")
    assert rows(encode(p, params).select("id", "codes")) == rows(encode(p.repartition(7), params).select("id", "codes"))


def test_degenerate_inputs(spark):
    params = LshParams(dim=4, k=2, tables=3)
    v = vec_table(spark, [(1, [0.0] * 4), (2, [0.0] * 4), (3, [9.0, 0.0, 0.0, 0.0]), (4, None), (5, [1.0, None, 0.0, 0.0]), (6, [1.0]), (7, [float("nan")] * 4)])
    assert [r.id for r in validate_vectors(v, 4).orderBy("id").collect()] == [1, 2, 3]
    with pytest.raises(Exception):
        validate_vectors(v, 4, "fail").collect()
    empty = v.where("false")
    q = v.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    for way in ("broadcast_scan", "shuffle_join", "brute_force"):
        assert search.range_search(q, empty, params, 1.0, way).count() == 0
        assert search.range_search(q.where("false"), v, params, 1.0, way).count() == 0
        assert rows(search.range_search(q, v, params, 1e-12, way).select("qid", "id")) == [(1, 1), (1, 2), (2, 1), (2, 2), (3, 3)]


def test_vectors_of_one_dimension_and_odd_lengths(spark):
    v = vec_table(spark, [(i, [float(i)]) for i in range(20)])
    found = apps.self_join(v, LshParams(dim=1, k=1, tables=12, radius=1.0), 1.0)
    assert {(r.id_a, r.id_b) for r in found.collect()} <= {(i, i + 1) for i in range(19)}
    three = vec_table(spark, [(i, [float(i), 0.0, 1.0]) for i in range(5)])
    assert encode(three, LshParams(dim=3, k=2, tables=2)).count() == 5


def test_copies_are_collapsed_and_clusters_found(spark):
    v = vec_table(spark, [(1, [0.0] * 4), (2, [0.0] * 4), (3, [0.1, 0.0, 0.0, 0.0]), (4, [5.0, 0.0, 0.0, 0.0]), (5, [5.0, 0.0, 0.0, 0.0])])
    pairs, members = apps.near_duplicates(v, LshParams(dim=4, k=1, tables=20, radius=0.5), 0.5)
    assert {(r.id_a, r.id_b) for r in pairs.collect()} == {(1, 3)}
    assert rows(apps.cluster(pairs, members)) == [(1, 1), (1, 2), (1, 3), (4, 4), (4, 5)]


def test_a_long_chain_is_one_cluster(spark):
    n = 300
    pairs = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(1000, 1001), (1000, 1002)], "id_a long, id_b long")
    members = spark.range(n + 1).unionAll(spark.range(1000, 1004)).select("id", F.col("id").alias("representative"))
    got = {r.id: r.cluster for r in apps.cluster(pairs, members).collect()}
    assert got == {i: 0 for i in range(n + 1)} | {1000: 1000, 1001: 1000, 1002: 1000, 1003: 1003}


def test_metrics_by_hand(spark):
    truth = spark.createDataFrame([(1, 1, 0.1), (1, 2, 0.2), (2, 1, 0.3)], "qid long, id long, dist double")
    found = spark.createDataFrame([(1, 1, 0.1)], "qid long, id long, dist double")
    got = metrics.macro_recall(found, truth).first()
    assert (got.macro_recall, round(got.micro_recall, 4), got.n_queries) == (0.25, 0.3333, 2)
    assert metrics.precision(found, truth).first().precision == 1


def test_tuned_schemes_reach_the_recall(spark):
    q, p = parts(spark, SMALL, "user_series")
    q, p = q.unionAll(p.select("id", "vec").limit(5)).persist(), p.persist()
    for name in COMPARED:
        base = compared("user_series", name, scheme="pairing")
        best = tuning.grid_search(q, p, base, base.radius, (4, 6), (6, 10, 16)).first()
        assert best is not None and best.recall >= 0.9
        got = search.range_search(q, p, base.with_(k=best.k, m=best.m), base.radius)
        truth = search.brute_force(q, p, base.radius, 30)
        m = metrics.macro_recall(got, truth).first()
        assert m.macro_recall is None or m.macro_recall >= 0.9


def test_zscore_and_sparse(spark):
    v = vec_table(spark, [(1, [1.0, 3.0]), (2, [2.0, 2.0])])
    assert rows(v.select("id", zscore(F.col("vec")).alias("z"))) == [(1, [-1.0, 1.0]), (2, [0.0, 0.0])]
    s = spark.createDataFrame([(1, [0, 3], [1.0, 2.0])], "id long, i array<int>, x array<double>")
    assert files.densify(s, "i", "x", 4).first().vec == [1.0, 0.0, 0.0, 2.0]


def test_plans_have_the_intended_shape(spark):
    q, p = parts(spark, SMALL, "image")
    params = compared("image", "double")

    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    scan = plan(search.broadcast_scan(q, p, params, R))
    assert "Exchange" not in scan and "ReadSchema: struct<vec_id:bigint,embedding:array<float>>" in scan
    joined = plan(search.candidates(q, p, params, "first_collision"))
    assert "Cartesian" not in joined and "NestedLoop" not in joined


def test_exact_search_of_vectors_with_large_norms(spark):
    rng = np.random.default_rng(2)
    x = rng.standard_normal((50, 64)) + 1e6
    near = x + rng.standard_normal(x.shape) * 0.0004
    q = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "qid long, qvec array<double>")
    p = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(near)], "id long, vec array<double>")
    want = {(i, j) for i in range(50) for j in range(50) if np.linalg.norm(x[i] - near[j]) <= 0.01}
    assert len(want) == 50 and {(r.qid, r.id) for r in search.brute_force(q, p, 0.01, 64).collect()} == want


def test_queries_beyond_a_broadcast(spark, monkeypatch):
    q, p = parts(spark, SMALL, "image")
    params = compared("image", "double", scheme="pairing")
    want = {(r.qid, r.id) for r in search.range_search(q, p, params, R, "auto").collect()}
    assert search.choose_strategy(True, "pairing") == "broadcast_scan" and search.choose_strategy(False, "independent") == "shuffle_join"
    monkeypatch.setattr(search, "BROADCAST_BYTES", 64 * 8 * 7)
    assert search.one_block(q, 64) is None
    blocks = list(search.query_blocks(q, 64))
    assert len(blocks) > 1 and sum(len(ids) for ids, _ in blocks) == q.count()
    assert {(r.qid, r.id) for r in search.range_search(q, p, params, R, "auto").collect()} == want
    assert {(r.qid, r.id) for r in search.range_search(q, p, params, R, "broadcast_scan").collect()} == want
    assert {(r.qid, r.id, r.rank) for r in search.knn(q, p, params, 3).collect()} == {(r.qid, r.id, r.rank) for r in search.ranked(search.broadcast_scan(q, p, params, None), 3).collect()}
