"""Connected components by alternating large-star and small-star steps: every step is a sum by node and a join, and each round is
written to shared storage, so that neither lineage nor any task grows with a component."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vecbucket.llm.common import drop_paths, fresh_path, materialise_at, split_join


def _step(edges: DataFrame, large: bool) -> DataFrame:
    """edges: (u, v) with u > v. Large star: higher neighbours move to a node's least one; small star: lower ones do."""
    ends = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    least = ends.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    joined = split_join(ends, least, ["u"])
    if large:
        out = joined.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionAll(least.select("u", F.col("m").alias("v")))
    return out.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node of an edge: component is the least node reachable. edges: two columns of longs."""
    a, b = edges.columns
    spark = edges.sparkSession
    now = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    path, seen = None, None
    for _ in range(max_rounds):
        target = fresh_path(spark, "star")
        now = materialise_at(_step(_step(now, True), False), target)
        state = now.agg(F.count("*"), F.sum(F.hash("u", "v").cast("decimal(38,0)"))).first()
        if path:
            drop_paths(spark, [path])
        path = target
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionAll(now.select("v", "v").distinct().toDF("node", "component"))
