"""Applications of the search: self-joins, near-duplicates, linkage, clusters, correlated series, set similarity."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vecbucket.operators.encode import bucket_keys, encode
from vecbucket.operators.storage import materialise
from vecbucket.params import LshParams
from vecbucket.sources.vectors import distance, is_complete


def collapse_copies(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(one row for each distinct vector, membership id -> representative). Copies would collide in every table, so they are
    taken out before hashing and put back after."""
    marked = points.select("id", "vec", F.sha2(F.to_json(F.struct("vec")), 256).alias("print"))
    first = marked.groupBy("print").agg(F.min("id").alias("representative"))
    members = marked.select("id", "print").join(first, "print").select("id", "representative")
    return points.join(first.select(F.col("representative").alias("id")), "id", "left_semi"), members


def self_join(points: DataFrame, params: LshParams, radius: float, key: str = "hash64") -> DataFrame:
    """(id_a, id_b, dist) with id_a < id_b within the radius, found through buckets; each pair once.

    Vectors are written once, for three readers. Keys carry ids alone, and only vectors of candidates are fetched.
    """
    points = materialise(points.where(is_complete(F.col("vec"), params.dim)).select("id", "vec"), "points")
    keyed = bucket_keys(encode(points, params), params, key)
    a = keyed.select("table_no", "bucket_key", F.col("id").alias("id_a"))
    b = keyed.select("table_no", "bucket_key", F.col("id").alias("id_b"))
    pairs = materialise(a.join(b, ["table_no", "bucket_key"]).where("id_a < id_b").select("id_a", "id_b").distinct(), "pairs")
    asked = pairs.select(F.col("id_a").alias("id")).unionAll(pairs.select("id_b")).distinct()
    fetched = points.join(asked, "id", "left_semi")
    with_a = pairs.join(fetched.select(F.col("id").alias("id_a"), F.col("vec").alias("va")), "id_a")
    with_b = with_a.join(fetched.select(F.col("id").alias("id_b"), F.col("vec").alias("vb")), "id_b")
    return with_b.select("id_a", "id_b", distance(F.col("va"), F.col("vb")).alias("dist")).where(F.col("dist") <= radius)


def near_duplicates(points: DataFrame, params: LshParams, radius: float) -> tuple[DataFrame, DataFrame]:
    """(pairs of representatives, membership): copies are not expanded into pairs."""
    distinct, members = collapse_copies(points)
    return self_join(distinct, params, radius), members


def _star_step(edges: DataFrame, large: bool) -> DataFrame:
    """edges: (u, v) with u > v. Each node's higher neighbours (large) or lower ones and itself (small) move to its least neighbour."""
    ends = edges.unionAll(edges.select("v", "u")) if large else edges
    least = ends.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    joined = ends.join(least, "u")
    moved = joined.where("v > u").select("v", "m") if large else joined.select("v", "m").unionAll(least)
    return moved.toDF("a", "b").where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()


def cluster(pairs: DataFrame, members: DataFrame) -> DataFrame:
    """(id, cluster): least id reachable over near pairs and copies, by alternating large-star and small-star steps.

    Rounds go on until the edges are stars, so a chain of any length is one cluster; their number grows with the logarithm of it.
    Each round is written to shared storage (spark.checkpoint.dir) to cut the lineage.
    """
    edges = materialise(pairs.where("id_a <> id_b").select(F.greatest("id_a", "id_b").alias("u"), F.least("id_a", "id_b").alias("v")).distinct(), "edges")
    while True:
        branching = edges.groupBy("u").agg(F.count("*").alias("n")).where("n > 1")
        if branching.isEmpty() and edges.join(edges.select(F.col("v").alias("u")), "u", "left_semi").isEmpty():
            break
        edges = materialise(_star_step(_star_step(edges, True), False), "edges")
    found = members.join(edges, members["representative"] == edges["u"], "left")
    return found.select("id", F.coalesce("v", "representative").alias("cluster"))


def correlation_of(dist, length: int):
    """Pearson correlation of two z-scored series from their distance."""
    return 1 - dist * dist / (2 * length)


def minhash_keys(sets: DataFrame, k: int, tables: int, seed: int = 1) -> DataFrame:
    """(id, table_no, bucket_key) of sets of strings: each of k * tables values is the least salted hash of the set's items."""
    values = F.transform(F.sequence(F.lit(0), F.lit(k * tables - 1)), lambda i: F.array_min(F.transform("items", lambda x: F.xxhash64(x, i + seed * 1000))))
    coded = sets.where(F.size("items") > 0).select("id", values.alias("codes"))
    keys = F.transform(F.sequence(F.lit(0), F.lit(tables - 1)), lambda t: F.array_join(F.slice("codes", t * k + 1, F.lit(k)), ","))
    return coded.select("id", F.posexplode(keys).alias("table_no", "bucket_key"))
