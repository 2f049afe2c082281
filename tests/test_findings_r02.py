"""Tests that failed before the findings of the second round were dealt with."""

import math

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from conftest import SMALL, duck_rows, rows
from pyspark.sql import functions as F

from vecbucket import catalog


def close(a, b) -> bool:
    if isinstance(a, float) and isinstance(b, (int, float)):
        return math.isclose(a, b, rel_tol=2e-6, abs_tol=2e-6)
    return a == b


def same(got, want) -> bool:
    return len(got) == len(want) and all(close(x, y) for a, b in zip(got, want) for x, y in zip(a, b))


@pytest.fixture(scope="module")
def copies(tmp_path_factory):
    """Embeddings with copies and near copies of queries among the points, and DuckDB over them."""
    folder = tmp_path_factory.mktemp("copies")
    base = pq.read_table(f"{SMALL}/embeddings.parquet").slice(0, 120)
    x = np.stack(base.column("embedding").to_pylist()).astype(np.float32)
    x[1::10] = x[::10]
    x[2::10] = x[::10] + np.float32(0.01)
    x[3::10] = x[::10] + np.float32(0.04)
    made = pa.table({"vec_id": base.column("vec_id"), "embedding": pa.array(list(x), pa.list_(pa.float32())), "label": base.column("label")})
    pq.write_table(made, folder / "embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{folder}/embeddings.parquet'")
    return str(folder), con


def test_histogram_has_cells_below_its_range(spark, copies):
    folder, con = copies
    got = rows(catalog.queries()["distance_histogram"](spark, folder))
    assert got == duck_rows(con, catalog.oracle_sql()["distance_histogram"])
    assert min(bucket for bucket, _ in got) < 0


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["range_join_norm", "grid_range_join"])
def test_range_joins_shuffle_no_vectors(spark, duck, name):
    df = catalog.queries()[name](spark, SMALL)
    assert "Join" not in plan(df)
    assert same(rows(df), duck_rows(duck, catalog.oracle_sql()[name]))


def test_range_join_against_brute_force_with_ties_and_blocks(spark, monkeypatch):
    from vecbucket.operators import search
    from vecbucket.plans.surroundings import _sums

    x = np.random.default_rng(5).integers(0, 4, (70, 4)).astype(float)
    q = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x[:20])], "qid long, qvec array<double>")
    p = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    dist = np.linalg.norm(x[:20, None] - x[None], axis=2)
    close_by = np.abs(x[:20].sum(axis=1)[:, None] - x.sum(axis=1)[None]) <= 2
    for size in (search.BROADCAST_BYTES, 8 * 4 * 6):
        monkeypatch.setattr(search, "BROADCAST_BYTES", size)
        monkeypatch.setattr(search, "BAND_ROWS", 7)
        found = {(r.qid, r.id) for r in search.range_join(q, p, _sums, 2.0, 2.0, 4).collect()}
        assert found == {(int(i), int(j)) for i, j in zip(*np.nonzero(close_by & (dist <= 2)))}
        counts = {r.qid: (r.passed, r.near) for r in search.range_join_counts(q, p, _sums, 2.0, 2.0, 4).collect()}
        assert counts == {i: (int(close_by[i].sum()), int((close_by[i] & (dist[i] <= 2)).sum())) for i in range(20)}


@pytest.mark.parametrize("name", ["angle_estimates_sign_dense", "angle_estimates_sign_double_hadamard", "angle_estimates_sign_sparse_hadamard", "collision_curve_dense", "collision_curve_double", "distance_estimates", "grid_table"])
def test_sums_over_pairs_list_no_pair(spark, copies, name):
    folder, con = copies
    df = catalog.queries()[name](spark, folder)
    assert "NestedLoop" not in plan(df) and "Cartesian" not in plan(df)
    assert same(rows(df), duck_rows(con, catalog.oracle_sql()[name]))


def test_grid_choice_lists_no_pair(spark, monkeypatch):
    from vecbucket.operators import search
    from vecbucket.plans import tuning
    from vecbucket.plans.methods import compared, parts

    q, p = parts(spark, SMALL, "image")
    base = compared("image", "double", scheme="pairing")
    df = tuning.evaluate_grid(q, p, base, base.radius, (4, 6), (4, 9))
    assert "NestedLoop" not in plan(df)
    want = rows(df)
    monkeypatch.setattr(search, "BROADCAST_BYTES", 64 * 8 * 7)
    assert same(rows(tuning.evaluate_grid(q, p, base, base.radius, (4, 6), (4, 9))), want)


@pytest.mark.parametrize("name", ["candidates_first_collision", "candidates_pairing_first_collision", "candidates_pairing_count", "candidates_by_family", "rnn_shuffle_join"])
def test_bucket_joins_shuffle_no_pair(spark, copies, monkeypatch, name):
    from vecbucket.operators import search

    folder, con = copies
    want = duck_rows(con, catalog.oracle_sql()[name])
    for sizes in ((search.PIECE, search.NEAR_PIECE), ((3, 5), (2, 7))):
        monkeypatch.setattr(search, "PIECE", sizes[0])
        monkeypatch.setattr(search, "NEAR_PIECE", sizes[1])
        df = catalog.queries()[name](spark, folder)
        assert "FlatMapCoGroupsInArrow" in plan(df) and same(rows(df), want)


GIVEN = [
    "collision_table", "cost_model_by_config", "double_bound_check", "hadamard_entries", "joint_collision_check", "params_source", "projection_covariance", "space_by_config", "sparse_bound_check",
    "tables_for_recall", "theoretical_density",
]


@pytest.mark.parametrize("name", GIVEN)
def test_theory_reads_a_given_table(spark, duck, name):
    df = catalog.queries()[name](spark, SMALL)
    assert df.inputFiles() and "FileScan parquet" in plan(df)
    got = rows(df)
    assert got and (name == "joint_collision_check" or same(got, duck_rows(duck, catalog.oracle_sql()[name])))


def test_joint_collisions_follow_independence_where_a_difference_is_flat(spark):
    got = catalog.queries()["joint_collision_check"](spark, SMALL).collect()
    assert {(r["shape"], r["k"]) for r in got} == {(s, k) for s in ("given", "rotated") for k in (1, 2, 4, 8)}
    assert all(abs(r["joint"] - r["independent"]) < 0.02 for r in got if r["k"] == 1)


def test_minhash_sets_meet_in_pieces(spark, monkeypatch):
    from vecbucket.operators import search
    from vecbucket.plans.surroundings import ml_minhash_links

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    df = ml_minhash_links(docs)
    assert "FlatMapCoGroupsInArrow" in plan(df)
    want = rows(df)
    monkeypatch.setattr(search, "PIECE", (3, 3))
    assert want and same(rows(ml_minhash_links(docs)), want)
