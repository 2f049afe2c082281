"""Vectors to codes in one narrow Arrow pass, and codes to bucket keys in Catalyst."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.functions import families
from vecbucket.params import LshParams
from vecbucket.sources.vectors import complete, to_matrix


def list_array(rows: np.ndarray, kind: pa.DataType) -> pa.Array:
    n, d = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(0, n * d + 1, max(d, 1), dtype=np.int32)[: n + 1]), pa.array(np.ascontiguousarray(rows).reshape(-1), kind))


def map_vectors(vectors: DataFrame, make, out: T.StructField, kind: pa.DataType, vec: str = "vec", dim: int | None = None, id_col: str = "id") -> DataFrame:
    """Add a list column computed from each batch's matrix; incomplete vectors are dropped before the crossing to Python."""
    base = vectors.where(complete(vectors, dim, vec)).select([c for c in vectors.columns if c != out.name])
    schema = T.StructType([*base.schema.fields, out])
    takes_id = id_col in vectors.columns

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                x = to_matrix(batch.column(batch.schema.get_field_index(vec)), dim)
                ids = batch.column(batch.schema.get_field_index(id_col)).to_numpy(zero_copy_only=False) if takes_id else None
                yield pa.RecordBatch.from_arrays([*batch.columns, list_array(make(x, ids), kind)], names=schema.names)

    return base.mapInArrow(run, schema)


def encode(vectors: DataFrame, params: LshParams, vec: str = "vec", id_col: str = "id") -> DataFrame:
    """Add `codes`. Points and queries must use equal parameters."""

    def make(x, ids):
        if params.perturb and ids is not None:
            x = families.shake(x, ids, params.perturb, params.seed)
        return families.codes(x, params)

    return map_vectors(vectors, make, T.StructField("codes", T.ArrayType(T.IntegerType(), False)), pa.int32(), vec, params.dim, id_col)


def precondition(vectors: DataFrame, dim: int, seed: int) -> DataFrame:
    """Replace vec by its randomised rotation, padded to a power of two."""
    padded = LshParams(dim=dim).padded
    out = map_vectors(vectors, lambda x, _: families.precondition(families.pad(x, padded), seed), T.StructField("rotated", T.ArrayType(T.DoubleType(), False)), pa.float64(), dim=dim)
    return out.drop("vec").withColumnRenamed("rotated", "vec")


def reduce_dimension(vectors: DataFrame, dim: int, out_dim: int, density: float, seed: int) -> DataFrame:
    """Rotation and sparse projection without rounding, scaled so that squared distances keep their mean."""
    params = LshParams(family="sparse_hadamard", dim=dim, k=out_dim, tables=1, density=density, seed=seed)
    out = map_vectors(vectors, lambda x, _: families.projections(x, params) / np.sqrt(out_dim), T.StructField("reduced", T.ArrayType(T.DoubleType(), False)), pa.float64(), dim=dim)
    return out.drop("vec").withColumnRenamed("reduced", "vec")


def _key(codes: Column, key: str) -> Column:
    if key == "exact":
        return F.array_join(codes, ",")
    if key == "hash64":
        return F.xxhash64(codes)
    raise ValueError("key is exact or hash64")


def _slice(codes: Column, group: Column, width: int) -> Column:
    return F.slice(codes, group * width + 1, F.lit(width))


def bucket_keys(encoded: DataFrame, params: LshParams, key: str = "exact", ordered: bool = False, keep: tuple[str, ...] = ("id",)) -> DataFrame:
    """Rows (keep..., table_no, bucket_key), one for each table: k codes each, or every two half-keys."""
    codes, w = F.col("codes"), params.width
    if params.scheme == "independent":
        keys = F.transform(F.sequence(F.lit(0), F.lit(params.tables - 1)), lambda t: _key(_slice(codes, t, w), key))
        return encoded.select(*keep, F.posexplode(keys).alias("table_no", "bucket_key"))
    pairs = [(i, j) for i in range(params.m) for j in range(params.m) if (i != j if ordered else i < j)]
    listed = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in pairs])
    keys = F.transform(
        listed,
        lambda p: F.struct((p["i"] * params.m + p["j"]).alias("table_no"), _key(F.concat(_slice(codes, p["i"], w), _slice(codes, p["j"], w)), key).alias("bucket_key")),
    )
    return encoded.select(*keep, F.explode(keys).alias("e")).select(*keep, "e.table_no", "e.bucket_key")


def half_keys(encoded: DataFrame, params: LshParams, key: str = "exact", keep: tuple[str, ...] = ("id",)) -> DataFrame:
    """Rows (keep..., half_no, half_key): m rows a vector instead of m (m - 1) / 2."""
    keys = F.transform(F.sequence(F.lit(0), F.lit(params.m - 1)), lambda g: _key(_slice(F.col("codes"), g, params.width), key))
    return encoded.select(*keep, F.posexplode(keys).alias("half_no", "half_key"))


def agreeing_groups(a: Column, b: Column, params: LshParams) -> Column:
    """The groups (tables or half-keys) in which two code arrays agree, in order."""
    w = params.width
    groups = F.sequence(F.lit(0), F.lit(params.groups - 1))
    return F.filter(groups, lambda g: _slice(a, g, w) == _slice(b, g, w))


def first_table(a: Column, b: Column, params: LshParams) -> Column:
    """The first table in which two vectors collide, null if none."""
    agree = agreeing_groups(a, b, params)
    if params.scheme == "independent":
        return F.get(agree, F.lit(0))
    return F.transform(F.array(agree), lambda g: F.when(F.size(g) >= 2, F.get(g, F.lit(0)) * params.m + F.get(g, F.lit(1))))[0]
