"""From raw documents to a mixed training corpus, in five stages, each written as Parquet and read by the next.

Every stage works on all its predecessor kept: toxic documents go, lines that repeat (nearly) stay once, one document of
each group of near duplicates stays, documents that hold a benchmark item go, and the rest is mixed to target weights.
All stages but the last return the columns of ``documents``; the last returns one row for each drawn document and pass.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cardex.llm import decontam, fuzzy_lines, mixing, near_dup, toxicity
from cardex.llm.common import documents, free_name, written


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored below 0.5, unchanged. Without usable labels all stay; null and empty texts are scored like any other."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.reject(docs, model, threshold=0.5)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents; of lines that are alike one occurrence stays. ``n_chars`` follows where a text loses lines; null texts stay null."""
    mark = free_name(docs, "_gone")
    done = fuzzy_lines.apply(docs, mark=mark, whole=True)
    return done.withColumn("n_chars", F.when(F.col(mark).isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long"))).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingles agree by 0.8 and more; null, empty and blank texts all stay."""
    return near_dup.keep_one(docs, width=5, percent=80)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item, unchanged; with no items all stay."""
    return decontam.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row for each document and pass drawn, by shard; a document without words is never drawn."""
    return mixing.shuffled(mixing.plan(docs, carry=("text", "lang")))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_benchmark_leaks),
    ("mixing", mix_sources),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)


#: The scores of a trained model and the sampled permutations are not stated in SQL; the stages are tested against brute force.
ORACLE_SQL = None
