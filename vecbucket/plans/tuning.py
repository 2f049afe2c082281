"""Radius calibration, the cost model and grid search on samples."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vecbucket.functions import theory
from vecbucket.operators import pairs, search
from vecbucket.params import LshParams
from vecbucket.plans import experiments
from vecbucket.sources.vectors import is_complete


def calibrate_radius(queries: DataFrame, points: DataFrame, dim: int, targets: tuple[int, ...] = (10, 25, 50, 100)) -> DataFrame:
    """(target, radius): radii at which a query has `target` neighbours on average, midway between two consecutive distances."""
    return points.sparkSession.createDataFrame(list(experiments.calibrate(queries, points, dim, targets).items()), "target int, radius double")


def cost(params: LshParams, candidates: float) -> float:
    """Operations to answer one query: hashing it and measuring its candidates."""
    return theory.hash_ops(params) + theory.filter_ops(candidates, params.dim)


def evaluate_grid(queries: DataFrame, points: DataFrame, base: LshParams, radius: float, ks: tuple[int, ...], ms: tuple[int, ...]) -> DataFrame:
    """(k, m, recall, candidates, hash_ops, filter_ops) of every pairing scheme, in one pass over the points a block of queries.

    Vectors are encoded once at the greatest k and m; narrower half-keys are prefixes of wider ones and fewer are a prefix of the
    list, so no cell of the grid hashes anything again. Codes are compared one by one, which checks the keys of `experiments.grid`.
    """
    top = base.with_(scheme="pairing", k=max(ks), m=max(ms))
    counts, n = pairs.counts_by_scheme(queries, points, top, radius, ks, ms)
    by_query = counts.groupBy("k", "m", "qid").agg(*[F.sum(c).alias(c) for c in ("n_true", "n_found", "n_cand")])
    out = by_query.groupBy("k", "m").agg(F.avg(F.when(F.col("n_true") > 0, F.col("n_found") / F.col("n_true"))).alias("recall"), (F.sum("n_cand") / F.lit(max(1, n))).alias("candidates"))
    ops = F.create_map(*[x for k in ks for m in ms for x in (F.lit(f"{k},{m}"), F.lit(theory.hash_ops(top.with_(k=k, m=m))))])
    return out.withColumns({"hash_ops": F.element_at(ops, F.concat_ws(",", "k", "m")), "filter_ops": F.col("candidates") * base.dim})


def grid_search(queries: DataFrame, points: DataFrame, base: LshParams, radius: float, ks=(4, 6, 8, 10, 12), ms=(4, 6, 8, 12, 16), recall: float = 0.9) -> DataFrame:
    """The cheapest scheme of the grid whose recall reaches the target; ties to lesser k, then m. Empty if none does."""
    grid = evaluate_grid(queries, points, base, radius, tuple(ks), tuple(ms))
    return grid.where(F.col("recall") >= recall).orderBy(F.col("hash_ops") + F.col("filter_ops"), "k", "m").limit(1)


def predicted_selectivity(queries: DataFrame, points: DataFrame, params: LshParams) -> float:
    """Share of all pairs that become candidates, by the collision law at their distances; every query meets every point, in blocks."""
    law = theory.pairing_recall if params.scheme == "pairing" else theory.expected_recall
    at = np.concatenate([np.linspace(0, 8, 801), np.geomspace(8.1, 1e4, 200)])
    known = np.array([law(float(u), params.k, params.groups, params.w) for u in at])
    total, pairs = 0.0, 0
    for _, q in search.query_blocks(queries, params.dim):
        sent = points.sparkSession.sparkContext.broadcast(q)

        def run(batches, sent=sent):
            share, n = 0.0, 0
            for x in experiments._tiles(batches, len(sent.value)):
                dist = np.sqrt(search.squared_table(x, sent.value)[0]) / params.radius
                share, n = share + float(np.interp(dist, at, known).sum()), n + dist.size
            yield pa.RecordBatch.from_arrays([pa.array([share]), pa.array([n], pa.int64())], names=["share", "n"])

        got = points.where(is_complete(F.col("vec"), params.dim)).select("vec").mapInArrow(run, "share double, n long").agg(F.sum("share"), F.sum("n")).first()
        total, pairs = total + (got[0] or 0.0), pairs + (got[1] or 0)
    return total / max(1, pairs)


def explain_choice(queries: DataFrame, points: DataFrame, params: LshParams) -> DataFrame:
    """(strategy, operations, shuffled_rows, selectivity, chosen): what each strategy would cost, and the one that `auto` takes."""
    spark = queries.sparkSession
    nq, n, share = queries.count(), points.count(), predicted_selectivity(queries, points, params)
    hashing, measuring = theory.hash_ops(params) * (n + nq), share * n * nq * params.dim
    rows = [
        ("brute_force", float(n) * nq * params.dim, 0),
        ("broadcast_scan", hashing + measuring, 0),
        ("shuffle_join", hashing + measuring, (n + nq) * params.n_tables),
    ]
    if params.scheme == "pairing":
        rows.append(("pairing_count", hashing + measuring, (n + nq) * params.m))
    chosen = search.choose_strategy(search.one_block(queries, params.dim, 12 * params.groups) is not None, params.scheme)
    return spark.createDataFrame([(a, b, c, share, a == chosen) for a, b, c in rows], "strategy string, operations double, shuffled_rows long, selectivity double, chosen boolean")
