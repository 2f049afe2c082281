"""Accuracy and cost measures of searches."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def recall_table(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, n_true, n_found) of queries that have a true neighbour; those without any found stay with 0."""
    hit = truth.select("qid", "id").join(found.select("qid", "id").withColumn("hit", F.lit(1)), ["qid", "id"], "left")
    return hit.groupBy("qid").agg(F.count("*").alias("n_true"), F.coalesce(F.sum("hit"), F.lit(0)).alias("n_found"))


def macro_recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: recall averaged over queries, pooled over pairs, and the number of queries counted."""
    return recall_table(found, truth).agg(
        F.avg(F.col("n_found") / F.col("n_true")).alias("macro_recall"), (F.sum("n_found") / F.sum("n_true")).alias("micro_recall"), F.count("*").alias("n_queries")
    )


def precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of returned pairs that are true; 1 wherever candidates are verified exactly."""
    right = found.select("qid", "id").join(truth.select("qid", "id").withColumn("right", F.lit(1)), ["qid", "id"], "left")
    return right.agg(F.avg(F.coalesce("right", F.lit(0))).alias("precision"), F.count("*").alias("n_returned"))


def candidate_counts(pairs: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, n): candidates of each query, 0 included."""
    return queries.select("qid").join(pairs.groupBy("qid").agg(F.count("*").alias("n")), "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))


def selectivity(pairs: DataFrame, queries: DataFrame, n_points: Column | int) -> DataFrame:
    return candidate_counts(pairs, queries).agg((F.avg("n") / n_points).alias("selectivity"))


def neighbors_at_radius(truth: DataFrame, queries: DataFrame) -> DataFrame:
    return candidate_counts(truth, queries).agg(F.avg("n").alias("mean_neighbors"))


def improvement(report: DataFrame, baseline: str, value: str) -> DataFrame:
    """Percent by which each family lies below the baseline, by workload and target."""
    base = report.where(F.col("family") == baseline).select("workload", "target", F.col(value).alias("base"))
    return report.join(base, ["workload", "target"]).withColumn("improvement_percent", 100 * (F.col("base") - F.col(value)) / F.col("base")).drop("base")


def recall_gap(report: DataFrame) -> DataFrame:
    return report.groupBy("workload", "target").agg((F.max("recall") - F.min("recall")).alias("recall_gap"))


def seconds(df: DataFrame, repeat: int = 1) -> float:
    """Median wall time of running a plan into nowhere."""
    took = []
    for _ in range(repeat):
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return sorted(took)[len(took) // 2]
