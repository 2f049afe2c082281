"""A training corpus from `documents`, in stages; each works on all that its predecessor kept.

1. quality classifier: documents that it rejects go;
2. MinHash near-dedup: one document of each group stays;
3. substring dedup: passages of 35 words or more that repeat across the corpus go;
4. PII: validated personal data get pseudonyms;
5. packing: token windows, as pieces of documents.

Defined results: null and empty texts are scored like any other by the classifier, are nobody's near copies, lose nothing, and are
packed as the end id alone where the classifier keeps them; very long texts are worked on whole; rows that share a doc_id or have
none are told apart by their texts, and repeated rows leave one; among equal candidates the least doc_id stays, rows without one
last; an empty table gives no piece; other columns of `documents` pass through all stages but the last unchanged, whatever their
names. The pseudonyms' key is that of `pii.key_of`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from vecbucket.llm import near_dedup, packing, pii, quality_model, substring_index
from vecbucket.llm.common import materialise


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.digests(packing.pack(docs))


STAGES = [
    ("quality classifier", quality_model.stage),
    ("minhash near-dedup", near_dedup.stage),
    ("substring dedup", substring_index.stage),
    ("pii pseudonyms", pii.stage),
    ("packing", pack),
]

#: A classifier and a tokenizer are no SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
