"""Helpers shared by the training-data operators: tables, shared scratch storage and word rules."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.operators.storage import drop_paths, fresh_path, materialise, materialise_at, scratch_root, shuffles_dropped

__all__ = ["drop_paths", "fresh_path", "materialise", "materialise_at", "scratch_root", "shuffles_dropped", "table", "free_names", "words_of", "let", "split_join"]

#: A word is a run of anything but space, tab, line feed, vertical tab, form feed and carriage return.
WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"
GAP_CHARS = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_names(df: DataFrame, *wanted: str) -> list[str]:
    """Column names that the table does not have, made from the wanted ones; columns are compared as Spark does, without case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def words_of(text: Column) -> Column:
    """The words of a text as an array; empty for null."""
    return F.coalesce(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), F.array().cast("array<string>"))


def let(value: Column, body) -> Column:
    """Bind a value once inside an expression: body(value) without computing value at each mention."""
    return F.transform(F.array(value), body)[0]


def split_join(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """A join on keys of which a few may hold a third of all rows on the left, with a right side summed up by the same keys.

    The keys' hash joins too. So the right side is exchanged anew, both inputs of the join are plain exchanges, and adaptive
    execution can split a large partition of the left one, which it can't where the join reads an aggregate's own partitioning.
    """
    hashed, name = F.xxhash64(*keys), free_names(left, "_jk")[0]
    return left.withColumn(name, hashed).join(right.withColumn(name, hashed), [name, *keys], how).drop(name)
