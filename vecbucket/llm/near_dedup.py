"""Near-duplicate documents by one-permutation MinHash with optimal densification, banded buckets and star-shaped edges.

1. Every text becomes the set of its distinct word shingles; documents with equal sets are one node, named by the least doc_id.
2. A node's signature has a value for each bin; bands of values are bucket keys. A bucket of n nodes yields n - 1 edges, from its
   least node to the others, so pairs are never listed. Components of these edges are families: any two nodes that share a
   bucket are in one family.
3. Links are confirmed on full sets. A family that fits a chunk is compared whole. Of a greater one the star edges are confirmed
   first. Where they don't connect it, it is cut into chunks of bounded size and of like set sizes, and each pair of chunks whose
   sizes allow a link is one group, which yields at most one edge a node: a spanning forest of the confirmed links.
4. Components of the confirmed edges are the classes. No bucket, family or partner is capped.

With bands of 8 values and 40 bands, were bins independent, a pair at similarity 0.85 would be missed with probability 3e-6, at 0.9
with 1e-10. In texts of few shingles bins depend on each other; there 0 of 4000 random pairs each were missed in which one set is the
other less one shingle, of 7, 8, 9 and 10.

Defined results: null, empty or wordless texts have no shingles and are linked with nothing; an empty table gives an empty result.
`classes` is about documents: one without doc_id has no class, rows that share a doc_id count as texts of one document, and extra
columns are replaced where they clash. `keep_one` is about rows: rows with or without doc_id, shared or not, are compared by their
texts, exactly one row of each class stays, and extra columns are passed through.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.llm.common import drop_paths, free_names, fresh_path, materialise, materialise_at, split_join, table
from vecbucket.llm.graph import components
from vecbucket.llm.shingles import bucket_keys, shingle_set, signature, similar


@dataclass(frozen=True)
class NearParams:
    shingle: int = 5
    percent: int = 85
    rows: int = 8
    bands: int = 40
    chunk_docs: int = 64
    chunk_shingles: int = 1 << 20
    block: int = 4096


def sketches(docs: DataFrame, doc_id: str, text: str, params: NearParams) -> DataFrame:
    """doc_id, n_shingles, two hashes of the whole set, and the bucket keys."""

    def run(batches):
        for batch in batches:
            sizes, first, second, keys = [], [], [], []
            for t in batch.column(1):
                values = shingle_set(t.as_py(), params.shingle)
                digest = np.frombuffer(xxhash.xxh3_128_digest(values.tobytes()), np.int64)
                sizes.append(len(values))
                first.append(digest[0])
                second.append(digest[1])
                keys.append(bucket_keys(signature(values, params.rows * params.bands), params.rows).view(np.int64) if len(values) else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(first, pa.int64()), pa.array(second, pa.int64()), pa.array(keys, pa.list_(pa.int64()))],
                names=["doc_id", "n_shingles", "h1", "h2", "keys"],
            )

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, n_shingles long, h1 long, h2 long, keys array<long>")


def star_edges(nodes: DataFrame) -> DataFrame:
    """nodes: node, keys. One edge from the least node of each bucket to every other: (center, node)."""
    entries = nodes.select("node", F.explode("keys").alias("key"))
    centers = entries.groupBy("key").agg(F.min("node").alias("center"), F.max("node").alias("top")).where("center < top").select("key", "center")
    return split_join(entries, centers, ["key"]).where("node <> center").select("center", "node").distinct()


def linked_roots(names: np.ndarray, sets: list[np.ndarray], params: NearParams) -> list[tuple[int, int]]:
    """(node, least node of its component) within one group, for nodes linked to a lesser one; exact on full sets."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(n), sizes)
    _, column, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = seen[column] > 1
    owner, column = owner[shared], column[shared]
    _, column = np.unique(column, return_inverse=True)
    inter = np.zeros((n, n), np.float64)
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    width = int(column[-1]) + 1 if len(column) else 0
    for begin in range(0, width, params.block):
        lo, hi = np.searchsorted(column, (begin, begin + params.block))
        dense = np.zeros((n, params.block), np.float32)
        dense[owner[lo:hi], column[lo:hi] - begin] = 1
        inter += dense @ dense.T
    union = sizes[:, None] + sizes[None, :] - inter
    i, j = np.nonzero(np.triu(100 * inter >= params.percent * union, 1) | np.triu(names[:, None] == names[None, :], 1))
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b in zip(i.tolist(), j.tolist()):
        a, b = find(a), find(b)
        if a != b:
            if names[a] > names[b]:
                a, b = b, a
            root[b] = a
    return [(int(names[x]), int(names[find(x)])) for x in range(n) if names[find(x)] != names[x]]


def _parts(n: Column, shingles: Column, params: NearParams) -> Column:
    """Chunks that a number of nodes with a number of shingles is cut into."""
    return F.greatest(F.ceil(n / params.chunk_docs), F.ceil(shingles / params.chunk_shingles)).cast("int")


def chunk_pairs(nodes: DataFrame, params: NearParams) -> DataFrame:
    """nodes: node, family, n_shingles. Adds a row for each pair of chunks that a node must be compared in: (b1, p1, b2, p2).

    A chunk is a part of a band of set sizes. Bands grow by 100 / percent, and a set can only be as similar as the lesser size is to the
    greater, so chunks meet within their band and with the bands beside it.
    """
    band = F.floor(F.log("n_shingles") / (-math.log(params.percent / 100) * 1.0001)).cast("int")
    banded = nodes.withColumn("band", band)
    sizes = banded.groupBy("family", "band").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("m")).select("family", "band", _parts(F.col("n"), F.col("m"), params).alias("parts"))
    beside = sizes
    for name, step in (("below", 1), ("above", -1)):
        beside = beside.join(sizes.select("family", (F.col("band") + step).alias("band"), F.col("parts").alias(name)), ["family", "band"], "left")
    placed = split_join(banded, beside, ["family", "band"]).withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))

    def others(count: Column, pair) -> Column:
        return F.when(count > 0, F.transform(F.sequence(F.lit(0), count - 1), pair)).otherwise(F.array().cast("array<struct<b1:int,p1:int,b2:int,p2:int>>"))

    def key(b1: Column, p1: Column, b2: Column, p2: Column) -> Column:
        return F.struct(b1.cast("int").alias("b1"), p1.cast("int").alias("p1"), b2.cast("int").alias("b2"), p2.cast("int").alias("p2"))

    b, p = F.col("band"), F.col("part")
    pairs = F.concat(
        others(F.col("parts"), lambda q: key(b, F.least(p, q), b, F.greatest(p, q))),
        others(F.coalesce("above", F.lit(0)), lambda q: key(b, p, b + 1, q)),
        others(F.coalesce("below", F.lit(0)), lambda q: key(b - 1, q, b, p)),
    )
    return placed.withColumn("pair", F.explode(pairs)).select(*nodes.columns, "pair.*")


def star_links(sets: DataFrame, stars: DataFrame, params: NearParams) -> DataFrame:
    """(node, root = center) of the star edges (center, node) that hold on full sets; a star is cut into parts, each with its center."""
    counts = stars.groupBy("center").agg(F.count("*").alias("n"))
    rays = split_join(stars, counts.select("center", F.ceil(F.col("n") / params.chunk_docs).cast("int").alias("parts")), ["center"])
    rays = rays.select("center", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int").alias("part"), "node")
    hubs = rays.select("center", "part", F.col("center").alias("node")).distinct()
    placed = split_join(rays.unionAll(hubs), sets.select("node", "values"), ["node"])

    def check(group: pa.Table) -> pa.Table:
        center, nodes = group.column("center")[0].as_py(), group.column("node").to_pylist()
        values = [np.frombuffer(v.as_py(), np.uint64) for v in group.column("values")]
        hubs = [v for n, v in zip(nodes, values) if n == center]
        near = {n for n, v in zip(nodes, values) if n != center and any(similar(v, h, params.percent) for h in hubs)}
        return pa.table({"node": pa.array(sorted(near), pa.int64()), "root": pa.array([center] * len(near), pa.int64())})

    return placed.groupBy("center", "part").applyInArrow(check, "node long, root long")


def confirmed_edges(docs: DataFrame, stars: DataFrame, families: DataFrame, doc_id: str, text: str, params: NearParams) -> DataFrame:
    """Spanning edges (node, root) of the links that hold on full sets, written. families: node, family, n_shingles.

    A family that fits a chunk is compared whole. Of a greater one the star edges are confirmed first; where they connect it, as
    they do with copies of one template, nothing is left to compare. Else its chunks are compared in pairs.
    """
    spark, path = docs.sparkSession, fresh_path(docs.sparkSession, "sets")
    sizes = families.groupBy("family").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("m"))
    members = split_join(families, sizes.select("family", _parts(F.col("n"), F.col("m"), params).alias("parts")), ["family"]).select("node", "family", "n_shingles", "parts")
    members = materialise_at(members, path + "-members")
    texts = docs.select(F.col(doc_id).cast("long").alias("node"), F.col(text).alias("text"))
    kinds = "node long, family long, n_shingles long, parts int, values binary"

    def to_sets(batches):
        for batch in batches:
            values = [shingle_set(t.as_py(), params.shingle).tobytes() for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(values, pa.binary())], names=["node", "family", "n_shingles", "parts", "values"])

    sets = materialise_at(texts.join(members, "node").select("text", "node", "family", "n_shingles", "parts").mapInArrow(to_sets, kinds), path)

    def link(group: pa.Table) -> pa.Table:
        names = group.column("node").to_numpy()
        found = linked_roots(names, [np.frombuffer(v.as_py(), np.uint64) for v in group.column("values")], params) if len(names) > 1 else []
        return pa.table({"node": pa.array([a for a, _ in found], pa.int64()), "root": pa.array([b for _, b in found], pa.int64())})

    links = sets.where("parts = 1").select("family", "node", "values").groupBy("family").applyInArrow(link, "node long, root long")
    great = members.where("parts > 1")
    if great.isEmpty():
        links = materialise(links, "links")
    else:
        large = sets.where("parts > 1")
        rays = split_join(stars, great.select("node").distinct(), ["node"])
        near = materialise(star_links(large, rays, params), "rays")
        labels = great.join(components(near), "node", "left").select("node", "family", F.coalesce("component", "node").alias("label"))
        apart = labels.groupBy("family").agg(F.min("label").alias("a"), F.max("label").alias("b")).where("a < b").select("family")
        paired = chunk_pairs(split_join(large, apart, ["family"]).select("node", "family", "n_shingles", "values"), params)
        rest = paired.groupBy("family", "b1", "p1", "b2", "p2").applyInArrow(link, "node long, root long")
        links = materialise(links.unionAll(near).unionAll(rest), "links")
    drop_paths(spark, [path, path + "-members"])
    return links


def classes(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", params: NearParams = NearParams()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row a row of `docs`."""
    sketched = materialise(sketches(docs, doc_id, text, params), "sketches")
    named = sketched.where("n_shingles > 0 AND doc_id IS NOT NULL")
    equal = named.groupBy("h1", "h2").agg(F.min("doc_id").alias("node"))
    rows = materialise(split_join(named.select("doc_id", "n_shingles", "h1", "h2", "keys"), equal, ["h1", "h2"]).select("doc_id", "n_shingles", "node", F.when(F.col("doc_id") == F.col("node"), F.col("keys")).alias("keys")), "nodes")
    nodes = rows.where("doc_id = node").select("node", "keys", "n_shingles")
    stars = materialise(star_edges(nodes), "stars")
    families = components(stars).withColumnRenamed("component", "family")
    families = families.join(nodes.groupBy("node").agg(F.max("n_shingles").alias("n_shingles")), "node")
    confirmed = confirmed_edges(docs, stars, families, doc_id, text, params)
    same = rows.where("doc_id <> node").select(F.col("doc_id").alias("node"), F.col("node").alias("root"))
    repeated = rows.groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("b")).where("a <> b").select(F.col("b").alias("node"), F.col("a").alias("root"))
    found = components(confirmed.unionAll(repeated))
    placed = rows.select("doc_id", "n_shingles", "node").join(found, "node", "left").select("doc_id", "n_shingles", F.coalesce("component", "node").alias("component_id"))
    alone = sketched.where("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return placed.unionAll(alone).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", params: NearParams = NearParams()) -> DataFrame:
    """One row of each class of rows, that of the least doc_id (none comes last); all others are near copies of it.

    Where doc_id names every row, classes of documents are classes of rows. Else each row first gets a number of its own, in
    a written copy of the table, so that repeated rows and rows without doc_id are compared like all others.
    """
    n, row = free_names(docs, "_n", "_row")
    if docs.groupBy(doc_id).agg(F.count("*").alias(n)).where(F.col(doc_id).isNull() | (F.col(n) > 1)).isEmpty():
        gone = classes(docs, doc_id, text, params).where("NOT kept").select(F.col("doc_id").alias(doc_id)).distinct()
        return docs.join(gone, doc_id, "left_anti")
    numbered = materialise(docs.withColumn(row, F.monotonically_increasing_id()), "numbered")
    placed = classes(numbered, row, text, params).select(F.col("doc_id").alias(row), F.col("component_id").alias("class"))
    order = F.struct(F.col(doc_id).isNull().alias("none"), F.col(doc_id).alias("id"), F.col(row).alias("row"))
    ranked = placed.join(numbered.select(row, order.alias("place")), row).select(row, "class", "place")
    least = ranked.groupBy("class").agg(F.min("place").alias("least"))
    gone = split_join(ranked.select(row, "class"), least, ["class"]).where(F.col(row) != F.col("least.row")).select(row)
    return numbered.join(gone, row, "left_anti").select(docs.columns)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one(docs).select(docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, list_transform(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'), lambda w: translate(w, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS ws FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS sh FROM d
), e AS (
  SELECT doc_id, len(sh) AS n, unnest(sh) AS x FROM s
), p AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b USING (x) WHERE a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))
), r(a, b) AS (
  SELECT DISTINCT doc_id, doc_id FROM d UNION SELECT r.a, p.b FROM r JOIN p ON r.b = p.a
), c AS (
  SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a
)
SELECT s.doc_id, len(sh)::BIGINT AS n_shingles, component_id, s.doc_id = component_id AS kept FROM s JOIN c USING (doc_id)
"""
