"""Functions for SQL users: native columns, and registration of UDFs, UDTFs and views in a session."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType

from vecbucket.functions.hadamard import hadamard
from vecbucket.functions.theory import collision_probability


def _erf_tail(x: Column) -> Column:
    """2 (1 - Phi(x)) for x >= 0 without an erf function: a composite Simpson rule for Phi(x) - 1/2 with 64 steps; beyond 8 it is 0."""
    top = F.least(x, F.lit(8.0))
    h = top / 64
    terms = F.transform(F.sequence(F.lit(0), F.lit(64)), lambda i: F.exp(-F.pow(h * i, 2) / 2) * F.when((i == 0) | (i == 64), 1.0).when(i % 2 == 1, 4.0).otherwise(2.0))
    area = F.aggregate(terms, F.lit(0.0), lambda a, t: a + t) * h / 3 / F.lit(2.5066282746310002)
    return 1 - 2 * area


def collision_probability_column(u: Column, w: float) -> Column:
    """Chance that one rounded projection agrees at distance u, as a native expression."""
    r = F.lit(w) / u
    return F.when(u <= 0, 1.0).otherwise(1 - _erf_tail(r) - 2 / (F.lit(2.5066282746310002) * r) * (1 - F.exp(-r * r / 2)))


@F.pandas_udf(DoubleType())
def l2_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else float(np.linalg.norm(np.asarray(x) - np.asarray(y))) for x, y in zip(a, b)])


@F.pandas_udf(DoubleType())
def collision(u: pd.Series, w: pd.Series) -> pd.Series:
    return pd.Series([collision_probability(x, y) for x, y in zip(u, w)])


@F.pandas_udf(ArrayType(DoubleType()))
def hadamard_transform(v: pd.Series) -> pd.Series:
    return v.map(lambda x: None if x is None else hadamard(np.asarray(x, float)[None, :])[0].tolist())


@F.pandas_udf(ArrayType(DoubleType()))
def mean_vector(v: pd.Series) -> list[float]:
    return np.mean(np.stack(v.tolist()), axis=0).tolist()


@F.udtf(returnType="table_no int, bucket_key string")
class BucketKeys:
    """SELECT * FROM t, LATERAL bucket_keys(t.codes, k): one row a table of k codes."""

    def eval(self, codes: list[int], k: int) -> Iterator[tuple[int, str]]:
        for t in range(len(codes) // k if codes else 0):
            yield t, ",".join(map(str, codes[t * k : (t + 1) * k]))


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Make the functions, and the tables of a folder as views, known to spark.sql."""
    spark.udf.register("l2_distance", l2_distance)
    spark.udf.register("collision_probability", collision)
    spark.udf.register("hadamard_transform", hadamard_transform)
    spark.udf.register("mean_vector", mean_vector)
    spark.udtf.register("bucket_keys", BucketKeys)
    if sf_dir:
        for name in ("embeddings", "documents", "events", "lineitem"):
            spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(f"vb_{name}")


def range_search_sql(spark: SparkSession, query_view: str, vector_view: str, radius: float, **options) -> DataFrame:
    """Range search between two views (qid, qvec) and (id, vec)."""
    from vecbucket.operators.search import range_search
    from vecbucket.params import LshParams

    strategy = options.pop("strategy", "auto")
    return range_search(spark.table(query_view), spark.table(vector_view), LshParams(radius=radius, **options), radius, strategy)
