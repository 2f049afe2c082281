"""The bucket index: ids by table and key, in Parquet partitioned by table and sorted by key; vectors stay where they are."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.operators.encode import bucket_keys, encode
from vecbucket.params import LshParams


def build_index(points: DataFrame, params: LshParams, key: str = "exact") -> DataFrame:
    return bucket_keys(encode(points, params), params, key)


def write_index(index: DataFrame, path: str, mode: str = "overwrite") -> None:
    """One shuffle by ranges of (table_no, key), which are also those of the files: a table has few files, and the least and greatest keys in
    their footers rule out row groups for a probe."""
    index.repartitionByRange("table_no", "bucket_key").sortWithinPartitions("table_no", "bucket_key").write.mode(mode).partitionBy("table_no").parquet(path)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("id", F.col("table_no").cast("int").alias("table_no"), "bucket_key")


def append_index(new_points: DataFrame, params: LshParams, path: str, key: str = "exact") -> None:
    write_index(build_index(new_points, params, key), path, "append")


def without_deleted(index: DataFrame, tombstones: DataFrame) -> DataFrame:
    """Deletions are a list of ids, taken out when the index is read."""
    return index.join(tombstones.select("id"), "id", "left_anti")


def bucket_sizes(index: DataFrame) -> DataFrame:
    return index.groupBy("table_no", "bucket_key").agg(F.count("*").alias("n"))
