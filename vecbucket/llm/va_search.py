"""Exact top-k by vector-approximation files.

1. The vectors are written twice, once each: as blocks of approximations, where every component is the number of its cell out of
   `cells` equal intervals of the block's range in that dimension; and exactly, in a table bucketed by row.
2. One scan of the cells against blocks of queries gives a lower and an upper bound of every inner product. A block answers with the
   rows whose upper bound reaches its own k-th greatest lower bound. Over all blocks, each query's k-th greatest lower bound is the
   threshold that a row's upper bound must reach; others can't be among the k best.
3. Exact vectors are read in the order of upper bounds: those of the first rows of each query, whose k-th best score is a new
   threshold; then those whose upper bound still reaches it. After that every k-th result is certain.

Only cells and rows of numbers move in the scan. The bucketed table of exact vectors is joined where it lies: vectors of rows that
were ruled out are never shuffled.

Defined results: vectors that are null or empty or hold a null or non-finite component, and rows without id, take no part; only vectors of
one length are compared; rows with the query's id are its own and no candidates; candidates that share an id are ranked each for
itself, repeated rows too; equal query rows are answered once, queries that share an id but not the vector each for itself; bounds are
widened by the rounding error of their sums, scores are exact, and one beyond 64 bits raises an error; an empty table gives an
empty result; extra columns are not used.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vecbucket.llm.common import fresh_path, materialise, shuffles_dropped, table


@dataclass(frozen=True)
class VaParams:
    k: int = 5
    cells: int = 64
    vectors_per_block: int = 4096
    queries_per_block: int = 1024
    first: int = 10


def whole_vectors(df: DataFrame, vec_id: str, vector: str, scale: int = 256) -> DataFrame:
    """id, v: floor(scale * x) of each component as a long, dim, and h, a hash of v; usable rows only."""
    x = F.transform(F.col(vector), lambda e: e.cast("double"))
    usable = F.col(vec_id).isNotNull() & (F.size(vector) > 0) & F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    whole = df.where(F.coalesce(usable, F.lit(False))).select(F.col(vec_id).cast("long").alias("id"), F.transform(x, lambda e: F.floor(e * scale).cast("long")).alias("v"))
    return whole.select("id", "v", F.size("v").alias("dim"), F.xxhash64("v").alias("h"))


def _matrix(column: pa.Array | pa.ChunkedArray, dim: int) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def approximate(x: np.ndarray, cells: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cell numbers, and the lower corner and width of the cells in each dimension."""
    low = x.min(axis=0)
    width = np.maximum(-(-(x.max(axis=0) - low + 1) // cells), 1)
    return ((x - low) // width).astype(np.uint16 if cells > 256 else np.uint8), low, width


def approximations(whole: DataFrame, params: VaParams) -> DataFrame:
    """Blocks: dim, block (its number), and as bytes the ids, hashes and cells of its vectors, and the cells' corner and width."""
    names = ["dim", "block", "ids", "hs", "cells", "low", "width"]

    def run(batches):
        number = TaskContext.get().partitionId() << 33
        for batch in batches:
            dims = batch.column(2).to_numpy()
            for dim in np.unique(dims).tolist():
                mine = batch.filter(pa.array(dims == dim))
                for at in range(0, mine.num_rows, params.vectors_per_block):
                    part = mine.slice(at, params.vectors_per_block)
                    cell, low, width = approximate(_matrix(part.column(1), dim), params.cells)
                    ids, hs = (part.column(i).to_numpy() for i in (0, 3))
                    yield pa.RecordBatch.from_arrays([pa.array([dim], pa.int32()), pa.array([number], pa.int64()), *(pa.array([a.tobytes()]) for a in (ids, hs, cell, low, width))], names=names)
                    number += 1

    return whole.select("id", "v", "dim", "h").mapInArrow(run, "dim int, block long, ids binary, hs binary, cells binary, low binary, width binary")


def bounds(q: np.ndarray, cell: np.ndarray, low: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper bounds of the inner products of queries with the vectors of a block, widened by what sums may lose by rounding."""
    q, corner, slack = q.astype(np.float64), cell.astype(np.float64) * width + low, width - 1.0
    base = q @ corner.T
    lost = (np.abs(q) @ (np.abs(corner) + slack).T) * ((q.shape[1] + 8) * np.finfo(np.float64).eps)
    return base + (np.minimum(q, 0) @ slack)[:, None] - lost, base + (np.maximum(q, 0) @ slack)[:, None] + lost


def open_rows(query_ids: np.ndarray, ids: np.ndarray, lower: np.ndarray, upper: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(query, row) places whose upper bound reaches the query's k-th greatest lower bound in this block; a query's own rows are left out."""
    own = query_ids[:, None] == ids[None, :]
    lower[own], upper[own] = -np.inf, -np.inf
    n = len(ids)
    floor = np.partition(lower, n - k, axis=1)[:, n - k] if n > k else np.full(len(query_ids), -np.inf)
    return np.nonzero((upper >= floor[:, None]) & ~own)


def scan(blocks: DataFrame, asked: DataFrame, params: VaParams) -> DataFrame:
    """query_id, probe, id, h, lower, upper of the rows that a block can't rule out for a query."""
    groups, turns = max(1, blocks.count()), max(1, -(-asked.count() // params.queries_per_block))
    turn = F.sequence(F.lit(0), F.lit(turns - 1))
    left = blocks.withColumn("part", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int")).withColumn("turn", F.explode(turn))
    right = asked.withColumn("turn", F.pmod(F.xxhash64("id", "h"), F.lit(turns)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    kinds = {"query_id": pa.int64(), "probe": pa.int64(), "id": pa.int64(), "h": pa.int64(), "lower": pa.float64(), "upper": pa.float64()}

    def answer(held: pa.Table, queries: pa.Table) -> pa.Table:
        out: list[list[np.ndarray]] = [[] for _ in kinds]
        if held.num_rows and queries.num_rows:
            dim = held.column("dim")[0].as_py()
            q, query_ids, probes = _matrix(queries.column("v"), dim), queries.column("id").to_numpy(), queries.column("h").to_numpy()
            for row in held.to_pylist():
                ids, hs, low, width = (np.frombuffer(row[c], np.int64) for c in ("ids", "hs", "low", "width"))
                cell = np.frombuffer(row["cells"], np.uint16 if params.cells > 256 else np.uint8).reshape(-1, dim)
                lower, upper = bounds(q, cell, low, width)
                i, j = open_rows(query_ids, ids, lower, upper, params.k)
                for column, values in zip(out, (query_ids[i], probes[i], ids[j], hs[j], lower[i, j], upper[i, j])):
                    column.append(values)
        return pa.table({name: pa.array(np.concatenate(c) if c else [], kind) for (name, kind), c in zip(kinds.items(), out)})

    keys = ("dim", "part", "turn")
    return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(answer, "query_id long, probe long, id long, h long, lower double, upper double")


def _kth(rows: DataFrame, value: str, k: int) -> DataFrame:
    """query_id, probe, floor: the k-th greatest value of each query that has k."""
    order = Window.partitionBy("query_id", "probe").orderBy(F.desc(value))
    best = rows.select("query_id", "probe", value).withColumn("place", F.row_number().over(order)).where(F.col("place") <= k)
    return best.where(F.col("place") == k).select("query_id", "probe", F.col(value).cast("double").alias("floor"))


def _above(rows: DataFrame, floors: DataFrame) -> DataFrame:
    """The rows whose upper bound reaches their query's floor, if it has one."""
    return rows.join(floors, ["query_id", "probe"], "left").where(F.col("floor").isNull() | (F.col("upper") >= F.col("floor"))).drop("floor")


def write_exact(whole: DataFrame) -> str:
    """The exact vectors as a table in shared scratch storage, bucketed and sorted by (id, h): joined by them, it is not exchanged."""
    spark, name = whole.sparkSession, f"vectors_{uuid.uuid4().hex}"
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    with shuffles_dropped(spark):
        whole.select("id", "h", "v").repartition(buckets, "id", "h").write.format("parquet").bucketBy(buckets, "id", "h").sortBy("id", "h").option("path", fresh_path(spark, name)).saveAsTable(name)
    return name


def exact_scores(pairs: DataFrame, exact: DataFrame, asked: DataFrame) -> DataFrame:
    """query_id, probe, vec_id, score of pairs of a query and a row."""
    found = pairs.select("query_id", "probe", "id", "h").hint("merge").join(exact, ["id", "h"])
    both = found.join(asked.select(F.col("id").alias("query_id"), F.col("h").alias("probe"), F.col("v").alias("q")), ["query_id", "probe"])
    score = F.aggregate(F.zip_with("q", "v", lambda a, b: a * b), F.lit(0).cast("long"), lambda s, x: s + x)
    return both.select("query_id", "probe", F.col("id").alias("vec_id"), score.alias("score"))


def search(vectors: DataFrame, is_query: Column, vec_id: str = "vec_id", vector: str = "embedding", params: VaParams = VaParams()) -> DataFrame:
    """query_id, rank, vec_id, score: the k greatest inner products of each query row with all other rows."""
    whole = whole_vectors(vectors, vec_id, vector)
    asked = materialise(whole_vectors(vectors.where(is_query), vec_id, vector).dropDuplicates(["id", "v"]), "asked")
    exact = vectors.sparkSession.table(write_exact(whole))
    # repeated rows have one name, and a bound each: they count as often as they come when floors are found, and are read once
    seen = materialise(scan(materialise(approximations(whole, params), "cells"), asked, params), "bounds")
    left = _above(seen, _kth(seen, "lower", params.k)).select("query_id", "probe", "id", "h", "upper").distinct()
    order = Window.partitionBy("query_id", "probe").orderBy(F.desc("upper"), "id", "h")
    placed = materialise(left.withColumn("place", F.row_number().over(order)), "left")
    best = materialise(exact_scores(placed.where(F.col("place") <= params.first), exact, asked), "best")
    rest = _above(placed.where(F.col("place") > params.first), _kth(best, "score", params.k))
    scores = best.unionAll(exact_scores(rest, exact, asked))
    ranks = Window.partitionBy("query_id", "probe").orderBy(F.desc("score"), F.asc("vec_id"))
    return scores.withColumn("rank", F.row_number().over(ranks)).where(F.col("rank") <= params.k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


ORACLE = r"""
WITH e AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2]))::BIGINT AS score
  FROM e q JOIN e c ON q.vec_id <> c.vec_id AND q.vec_id % 50 = 0
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
