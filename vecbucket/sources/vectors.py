"""Vector tables (id BIGINT, vec ARRAY<DOUBLE>): reading, checking and preparing."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_vectors(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """Only the two columns are read: the scan is pruned to them."""
    return df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))


def is_complete(vec: Column, dim: int | None = None) -> Column:
    good = vec.isNotNull() & ~F.exists(vec, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(good & (F.size(vec) == dim) if dim else good, F.lit(False))


def validate_vectors(vectors: DataFrame, dim: int | None = None, mode: str = "drop") -> DataFrame:
    """Rows with a null, non-finite or missing component or a wrong length are dropped, flagged, or raise when they are read."""
    if mode == "drop":
        return vectors.where(is_complete(F.col("vec"), dim))
    if mode == "flag":
        return vectors.withColumn("complete", is_complete(F.col("vec"), dim))
    if mode == "fail":
        return vectors.where(F.when(is_complete(F.col("vec"), dim), F.lit(True)).otherwise(F.raise_error("incomplete vector").cast("boolean")))
    raise ValueError("mode is drop, flag or fail")


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def distance(a: Column, b: Column) -> Column:
    return F.sqrt(squared_distance(a, b))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def pad_pow2(vec: Column, padded: int) -> Column:
    return F.concat(vec, F.array_repeat(F.lit(0.0), F.greatest(F.lit(padded) - F.size(vec), F.lit(0))))


def scale_to_radius(vec: Column, radius: float) -> Column:
    return F.transform(vec, lambda x: x / radius)


def zscore(vec: Column) -> Column:
    """By the vector's own mean and population deviation; a constant vector becomes zeros."""
    n = F.size(vec)
    mean = F.aggregate(vec, F.lit(0.0), lambda s, x: s + x) / n

    def centred(c: Column) -> Column:
        sd = F.sqrt(dot(c, c) / n)
        return F.transform(F.array(sd), lambda d: F.transform(c, lambda x: F.when(d > 0, x / d).otherwise(0.0)))[0]

    return F.transform(F.array(F.transform(F.array(mean), lambda m: F.transform(vec, lambda x: x - m))[0]), centred)[0]


def to_matrix(column: pa.Array, dim: int | None = None) -> np.ndarray:
    """A list column without nulls as a matrix, or one of `packed` vectors, whose length must be given."""
    if pa.types.is_binary(column.type):
        return _unpacked(column, dim)
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
    return flat.reshape(len(column), -1)


def _unpacked(column: pa.Array, dim: int) -> np.ndarray:
    if not len(column):
        return np.zeros((0, dim))
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    held, lengths = np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]], np.diff(ends)
    wide, out = lengths == 8 * dim, np.empty((len(column), dim))
    own = np.repeat(wide, lengths) if wide.any() and not wide.all() else slice(None) if wide.all() else slice(0)
    out[wide] = np.frombuffer(held[own].tobytes(), np.float64).reshape(-1, dim)
    rest = ~own if isinstance(own, np.ndarray) else slice(0) if wide.all() else slice(None)
    out[~wide] = held[rest].reshape(-1, dim)
    return out


def packed(vectors: DataFrame, dim: int) -> DataFrame:
    """(id, vec) of the complete vectors of this length, without loss: as bytes where a vector has only whole numbers up to 255, else as
    its doubles. What is read many times crosses to Python in one piece, and not number by number."""

    def run(batches):
        for batch in batches:
            ids, column = batch.column(0), batch.column(1)
            whole = np.asarray(ids.is_valid()) & (pc.fill_null(pc.list_value_length(column), -1).to_numpy(zero_copy_only=False) == dim)
            ids, column = ids.filter(pa.array(whole)), column.filter(pa.array(whole))
            x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(-1, dim)
            good = np.isfinite(x).all(axis=1)
            rows = [r.astype(np.uint8).tobytes() if narrow else r.tobytes() for r, narrow in zip(x[good], _narrow(x[good]))]
            yield pa.RecordBatch.from_arrays([ids.filter(pa.array(good)), pa.array(rows, pa.binary())], names=["id", "vec"])

    return vectors.select("id", "vec").mapInArrow(run, "id long, vec binary")


def _narrow(x: np.ndarray) -> np.ndarray:
    return ((x >= 0) & (x <= 255) & (x == np.floor(x))).all(axis=1)


def is_packed(vectors: DataFrame, name: str = "vec") -> bool:
    return vectors.schema[name].dataType == T.BinaryType()


def complete(vectors: DataFrame, dim: int | None, name: str = "vec") -> Column:
    """The condition on rows that searches read; packed vectors are complete."""
    return F.lit(True) if is_packed(vectors, name) else is_complete(F.col(name), dim)
