"""Columns of clashing names, very long texts, null ids, repeated labels, and the pipeline over empty tables."""

from pyspark.sql import functions as F

import corpus_pipeline
from cardex.llm import fuzzy_lines, near_dup, toxicity
from cardex.llm.common import free_name, held_out, learnable

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_columns_of_clashing_names_stay(spark):
    rows = [(1, "a line of some words\nanother", 7, 8, 9, 1), (2, "a line of some words\nmore", 7, 8, 9, 2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _key int, _gone int, _d int, _k int")
    done = fuzzy_lines.apply(docs, mark=free_name(docs, "_gone"), whole=True).orderBy("doc_id").collect()
    assert [(r.text, r._key, r._gone, r._d, r._k) for r in done] == [("a line of some words\nanother", 7, 8, 9, 1), ("more", 7, 8, 9, 2)]
    kept = near_dup.keep_one(docs)
    assert kept.columns == docs.columns and kept.count() == 2


def test_very_long_lines_are_compared(spark):
    long = " ".join(f"word{i % 977}x{i}" for i in range(9_000))
    rows = [(1, long), (2, long.replace("x4000", "y4000")), (3, long[: len(long) // 2])]
    done = fuzzy_lines.apply(spark.createDataFrame(rows, "doc_id long, text string"), whole=True).orderBy("doc_id").collect()
    assert [r.text for r in done] == [long, "", rows[2][1]]


def test_labels(spark):
    labels = spark.createDataFrame([(None, 1), (2, 0), (2, 1), (4, None), (7, 0)], "doc_id long, toxic int")
    open_ids = {r.id for r in labels.select(F.col("doc_id").alias("id")).where(~held_out(F.col("id")) & F.col("id").isNotNull()).collect()} - {4}
    assert {(r.id, r.toxic) for r in learnable(labels, "toxic", 10).collect()} == {x for x in ((2, 1), (7, 0)) if x[0] in open_ids}
    assert [r.h for r in spark.createDataFrame([(None,)], "d long").select(held_out(F.col("d")).alias("h")).collect()] == [False]
    docs = spark.createDataFrame([(None, "x"), (2, "bad words " * 30_000)], "doc_id long, text string")
    assert toxicity.score(docs, toxicity.train(docs, labels)).count() == 2


def test_pipeline_over_empty_tables(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
