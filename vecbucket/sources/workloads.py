"""The four experiment workloads re-expressed on the given tables: dense descriptors, z-scored frequency series, bounded counts,
and high-dimensional counts with incomplete rows dropped."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.sources.vectors import as_vectors, table, zscore

USER_DAYS, USER_HOURS, PART_MONTHS = 30, 720, 83
#: Series are made of the most frequent keys, so many: the points and queries of the published series.
TOP_KEYS = 1_010_000


def user_day_counts(events: DataFrame) -> DataFrame:
    day = F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date"))
    return events.where("user_id IS NOT NULL AND ts IS NOT NULL").groupBy(F.col("user_id").alias("id"), day.alias("slot")).agg(F.count("*").alias("n"))


def user_hour_counts(events: DataFrame) -> DataFrame:
    hour = F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 3600).cast("int")
    return events.where("user_id IS NOT NULL AND ts IS NOT NULL").groupBy(F.col("user_id").alias("id"), hour.alias("slot")).agg(F.count("*").alias("n"))


def part_month_counts(lineitem: DataFrame) -> DataFrame:
    month = (F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1
    return lineitem.where("l_partkey IS NOT NULL AND l_shipdate IS NOT NULL").groupBy(F.col("l_partkey").alias("id"), month.alias("slot")).agg(F.count("*").alias("n"))


def series_vectors(counts: DataFrame, length: int) -> DataFrame:
    """Counts by (id, slot) as dense vectors; slots outside the range are left out."""
    inside = counts.where(F.col("slot").between(0, length - 1))
    by_slot = F.map_from_entries(F.collect_list(F.struct("slot", "n")))
    dense = F.transform(F.sequence(F.lit(0), F.lit(length - 1)), lambda i: F.coalesce(F.element_at("by_slot", i), F.lit(0)).cast("double"))
    return inside.groupBy("id").agg(by_slot.alias("by_slot")).select("id", dense.alias("vec"))


def top_frequent(counts: DataFrame, n: int) -> DataFrame:
    """The n keys with the greatest totals, ties by key."""
    return counts.groupBy("id").agg(F.sum("n").alias("total")).orderBy(F.desc("total"), "id").limit(n)


def _numbered(values: np.ndarray, limit: int) -> tuple[np.ndarray, int]:
    """Each value's place among the distinct ones in order, and how many these are; by a table where the values' limit allows it."""
    if limit > 1 << 22:
        distinct, place = np.unique(values, return_inverse=True)
        return place, len(distinct)
    seen = np.zeros(limit, bool)
    seen[values] = True
    places = np.cumsum(seen, dtype=np.int32)
    return (places - 1)[values], int(places[-1])


def ngram_counts(docs: DataFrame, size: int, dim: int, id_col: str = "doc_id", text: str = "text", top: int = 255, where: str = "true") -> DataFrame:
    """Counts of a lower-cased text's character n-grams, hashed into `dim` cells and clipped to a byte. One narrow pass.

    `where` is a condition on id. It is applied before the rows cross to Python, which no optimiser can do after.
    """

    def run(batches):
        known: dict[str, int] = {}

        def cells_of(chars: np.ndarray, first: np.ndarray) -> np.ndarray:
            """The cell of each distinct gram, given by a place where it begins."""
            out = np.empty(len(first), np.int64)
            whole = chars[first[:, None] + np.arange(size)].tobytes()
            for row in range(len(first)):
                gram = whole[row * 4 * size : (row + 1) * 4 * size].decode("utf-32-le", "surrogatepass")
                at = known.get(gram)
                if at is None:
                    at = int(hashlib.md5(gram.encode("utf-8", "surrogatepass")).hexdigest()[:8], 16) % dim
                    if len(known) < 1 << 20:
                        known[gram] = at
                out[row] = at
            return out

        step = max(1, (8 << 20) // (8 * dim))
        for batch in (b.slice(i, step) for b in batches for i in range(0, b.num_rows, step)):
            bodies = [(value.as_py() or "").lower() for value in batch.column(1)]
            rows = np.zeros(batch.num_rows * dim, np.float64)
            begin = 0
            while begin < len(bodies):  # some millions of characters at a time, or one longer text
                stop, held = begin + 1, len(bodies[begin])
                while stop < len(bodies) and held + len(bodies[stop]) <= 1 << 21:
                    held += len(bodies[stop])
                    stop += 1
                chars = np.frombuffer("".join(bodies[begin:stop]).encode("utf-32-le", "surrogatepass"), "<u4")
                row = np.repeat(np.arange(begin, stop), [len(t) for t in bodies[begin:stop]])
                if len(chars) >= size:
                    letters, n_letters = _numbered(chars, 0x110000)
                    grams, n = letters, n_letters
                    for i in range(1, size):  # a gram is a shorter one, by its number, and a letter
                        grams, n = _numbered(grams[:-1].astype(np.int64) * n_letters + letters[i:], n * n_letters)
                    inside = np.flatnonzero(row[: len(row) - size + 1] == row[size - 1 :])
                    first = np.empty(n, np.int64)
                    first[grams] = np.arange(len(grams))
                    rows += np.bincount(row[inside] * dim + cells_of(chars, first)[grams[inside]], minlength=len(rows))
                begin = stop
            np.minimum(rows, top, out=rows)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, rows.size + 1, dim, dtype=np.int32)), pa.array(rows))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], names=["id", "vec"])

    chosen = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).alias("text")).where("id IS NOT NULL").where(where)
    return chosen.mapInArrow(run, "id long, vec array<double>")


def image(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return as_vectors(table(spark, sf_dir, "embeddings"), "vec_id", "embedding").where(where)


def user_series(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return series_vectors(user_day_counts(table(spark, sf_dir, "events")).where(where), USER_DAYS).select("id", zscore(F.col("vec")).alias("vec"))


def user_hours(spark: SparkSession, sf_dir: str, where: str = "true", top: int = TOP_KEYS) -> DataFrame:
    """Events by user and hour, of the users with most events, as long series."""
    counts = user_hour_counts(table(spark, sf_dir, "events"))
    frequent = counts.join(top_frequent(counts, top).select("id"), "id", "left_semi")
    return series_vectors(frequent.where(where), USER_HOURS).select("id", zscore(F.col("vec")).alias("vec"))


def part_series(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return series_vectors(part_month_counts(table(spark, sf_dir, "lineitem")).where(where), PART_MONTHS).select("id", zscore(F.col("vec")).alias("vec"))


def digits(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return ngram_counts(table(spark, sf_dir, "documents"), 3, 784, where=where)


def proteins(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    docs, complete = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").select("doc_id")
    return ngram_counts(docs.join(complete, "doc_id", "left_semi"), 4, 5408, where=where)


#: name: (vectors, dimensions, radius, condition that makes a row a query)
WORKLOADS = {
    "image": (image, 64, 1.2225, "id % 10 = 0"),
    "user_series": (user_series, USER_DAYS, 6.5, "id % 10 = 0"),
    "user_hours": (user_hours, USER_HOURS, 36.85, "id % 10 = 0"),
    "part_series": (part_series, PART_MONTHS, 10.75, "id % 10 = 0"),
    "digits": (digits, 784, 34.51, "id % 7 = 0"),
    "proteins": (proteins, 5408, 43.01, "conv(substr(md5(cast(id AS string)), 1, 8), 16, 10) % 100 < 12"),
}


def split(spark: SparkSession, sf_dir: str, workload: str) -> tuple[DataFrame, DataFrame]:
    """(queries as qid, qvec; points as id, vec): a deterministic hold-out by id, so no query is among the points."""
    make, _, _, condition = WORKLOADS[workload]
    queries = make(spark, sf_dir, condition)
    return queries.select(F.col("id").alias("qid"), F.col("vec").alias("qvec")), make(spark, sf_dir, f"NOT ({condition})")


def random_share(id_col: Column, percent: int, salt: str = "") -> Column:
    """Whether a row falls into a share that depends on its id alone."""
    return F.conv(F.substring(F.md5(F.concat(id_col.cast("string"), F.lit(salt))), 1, 8), 16, 10).cast("long") % 100 < percent


def sample_rows(vectors: DataFrame, n: int, salt: str = "sample") -> DataFrame:
    """n rows drawn uniformly by the hash of their id: the same ones at every run."""
    return vectors.orderBy(F.md5(F.concat(F.col("id").cast("string"), F.lit(salt))), "id").limit(n)
