"""Vectors in other formats: JSON lines, CSV, ORC, and pyspark.ml vectors, with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "id long, vec array<double>"


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).orc(path)


def read_csv(spark: SparkSession, path: str, dim: int) -> DataFrame:
    """One column an id, one column each component; a missing component is null."""
    names = [f"x{i}" for i in range(dim)]
    raw = spark.read.schema("id long, " + ", ".join(f"{n} double" for n in names)).csv(path)
    return raw.select("id", F.array(*names).alias("vec"))


def write_csv(vectors: DataFrame, path: str, dim: int) -> None:
    vectors.select("id", *[F.get("vec", F.lit(i)).alias(f"x{i}") for i in range(dim)]).write.mode("overwrite").csv(path)


def densify(df: DataFrame, indices: str, values: str, dim: int) -> DataFrame:
    """Sparse (indices, values) to a dense vec; unnamed components are 0."""
    at = F.map_from_arrays(indices, values)
    return df.withColumn("_at", at).withColumn("vec", F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda i: F.coalesce(F.element_at("_at", i), F.lit(0.0)))).drop("_at", indices, values)


def to_ml(vectors: DataFrame, column: str = "features") -> DataFrame:
    from pyspark.ml.functions import array_to_vector

    return vectors.withColumn(column, array_to_vector("vec"))


def from_ml(df: DataFrame, column: str = "features") -> DataFrame:
    from pyspark.ml.functions import vector_to_array

    return df.withColumn("vec", vector_to_array(column)).drop(column)
