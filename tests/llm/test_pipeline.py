from conftest import SMALL
from pyspark.sql import functions as F

import corpus_pipeline
from vecbucket.llm import near_dedup


def test_stages_take_effect_in_order(spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "minhash near-dedup", "substring dedup", "pii pseudonyms", "packing"]
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, kinds = docs.columns, docs.dtypes
    counts = [docs.count()]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SMALL).persist()
        assert docs.columns == columns and docs.dtypes == kinds
        assert docs.where(F.length("text") != F.col("n_chars")).count() == 0
        counts.append(docs.count())
    assert counts[0] > counts[1] > counts[2] == counts[3] == counts[4]
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SMALL)
    assert packed.select("doc_id").distinct().count() == counts[-1]
    assert packed.agg(F.sum("length")).first()[0] == packed.where("start = 0").agg(F.sum("doc_tokens")).first()[0]


def test_run_equals_the_stages(spark):
    whole = corpus_pipeline.run(spark, SMALL)
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SMALL)
    digest = [F.count("*"), F.sum("ids_crc32"), F.sum("length")]
    assert whole.agg(*digest).first() == docs.agg(*digest).first()


def test_one_row_stays_of_repeated_rows_and_copies_without_id(spark):
    a, b = (" ".join(f"{c}{i}" for i in range(60)) for c in "ab")
    given = [(5, a), (5, a), (None, a), (None, a + " more"), (5, b), (9, b), (None, b), (None, "c d"), (None, "c d"), (3, ""), (3, ""), (None, None)]
    df = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(given)], "doc_id long, text string, extra int").repartition(3)
    got = near_dedup.keep_one(df)
    assert got.columns == df.columns
    assert sorted(((r.doc_id, r.text) for r in got.collect()), key=repr) == sorted([(5, a), (5, b), (None, "c d"), (3, ""), (3, ""), (None, None)], key=repr)


def test_run_keeps_the_text_of_rows_that_come_twice_or_without_id(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    spark.read.parquet(f"{SMALL}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    sizes = {r.doc_id: r.doc_tokens for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    labelled = spark.read.parquet(f"{SMALL}/labels.parquet").select("doc_id")
    spare = docs.join(labelled, "doc_id", "left_anti").where(F.size(F.split("text", " ")) > 50).select(docs.columns)
    clean = [r.doc_id for r in spare.collect() if sizes.get(r.doc_id, 0) > 60][:6]
    twice, bare = docs.where(F.col("doc_id").isin(clean[:3])), docs.where(F.col("doc_id").isin(clean[3:])).withColumn("doc_id", F.lit(None).cast("long"))
    docs.unionAll(twice).unionAll(bare).write.mode("overwrite").parquet(f"{tmp_path}/again/documents.parquet")
    spark.read.parquet(f"{SMALL}/labels.parquet").write.parquet(f"{tmp_path}/again/labels.parquet")
    again = {r.doc_id: r.doc_tokens for r in corpus_pipeline.run(spark, f"{tmp_path}/again").collect()}
    assert len(clean) == 6 and again == sizes


def test_other_columns_pass_through_whatever_their_names(spark):
    names = "d k whole starts asked marks t1 t2 _jk _score score _found _made n_found n_replaced n_words n_removed kept_words _row _class _n node family component kept".split()
    plain = spark.read.parquet(f"{SMALL}/documents.parquet")
    docs = plain.withColumns({n: F.concat(F.lit(n), F.col("doc_id").cast("string")) for n in names})
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SMALL).persist()
        plain = stage(spark, plain, SMALL).persist()
        got = docs.collect()
        assert got and all(r[n] == f"{n}{r.doc_id}" for r in got for n in names)
        assert {(r.doc_id, r.text) for r in got} == {(r.doc_id, r.text) for r in plain.collect()}
