"""Exact search and hashing by matrices against plain loops: ties, several blocks of queries, floats, few rows; insertion by segment."""

import random

import pytest
from pyspark.sql import functions as F

from cardex.operators import baselines
from cardex.operators import chain as chains


def table(spark, n, width, levels, kind="int"):
    draw = random.Random(n)
    rows = [(i, [draw.randrange(levels) / (1 if kind == "int" else 7) for _ in range(width)]) for i in range(n)]
    rows = [(i, [int(x) for x in v] if kind == "int" else v) for i, v in rows]
    return spark.createDataFrame(rows, f"id long, v array<{kind}>"), rows


def plain(rows, asked, k, meet=lambda a, b: True):
    out = []
    for q, v in rows:
        if q % asked == 0:
            near = sorted((sum((x - y) ** 2 for x, y in zip(v, w)), i) for i, w in rows if i != q and meet(v, w))[:k]
            out += [(q, r + 1, i, d) for r, (d, i) in enumerate(near)]
    return out


@pytest.mark.parametrize("block", [3, 20_000])
@pytest.mark.parametrize("n,levels", [(700, 3), (700, 1000), (4, 5)])
def test_exact_search_equals_a_loop(spark, monkeypatch, block, n, levels):
    monkeypatch.setattr(baselines, "QUERY_BLOCK", block)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 50)
    try:
        desc, rows = table(spark, n, 4, levels)
        got = baselines.brute_force(desc, desc.where("id % 100 = 0"), 10)
        assert dict(got.dtypes)["dist"] == "bigint"
        assert sorted(map(tuple, got.collect())) == plain(rows, 100, 10)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_exact_search_makes_no_pairs(spark, capsys):
    desc, _ = table(spark, 50, 4, 9)
    baselines.brute_force(desc, desc.where("id % 10 = 0"), 3).explain()
    assert "Join" not in capsys.readouterr().out


def test_buckets_meet_once_and_only_in_a_shared_one(spark, capsys):
    desc, rows = table(spark, 600, 4, 6, "double")
    coded = desc.withColumn("code", F.array(F.floor(F.col("v")[0] * 3), F.floor(F.col("v")[1] * 3)).cast("array<double>"))
    found = baselines.nearest(coded, coded.where("id % 100 = 0"), 7, "code", "double")
    meet = lambda a, b: any(int(a[i] * 3) == int(b[i] * 3) for i in (0, 1))
    got, want = sorted(map(tuple, found.collect())), plain(rows, 100, 7, meet)
    assert [(q, r) for q, r, _, _ in got] == [(q, r) for q, r, _, _ in want]
    assert [d for *_, d in got] == pytest.approx([d for *_, d in want])
    found.explain()
    assert "Join" not in capsys.readouterr().out


def test_no_query(spark):
    desc, _ = table(spark, 20, 4, 6)
    assert baselines.brute_force(desc, desc.where("false"), 3).collect() == []


def test_insertion_one_by_one_deals_segments(spark):
    desc, _ = table(spark, 400, 3, 20)
    stored = chains.build(desc.where("id % 5 <> 4"), [0, 1, 2])
    held = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        parts = lambda **o: baselines.sequential(stored, desc.where("id % 5 = 4"), **o).nodes.select(F.spark_partition_id().alias("p")).distinct().count()
        untouched = baselines.sequential(stored, desc.where("false")).nodes.select(F.spark_partition_id().alias("p")).distinct().count()
        assert parts() > parts(one_task=True) and untouched > 0
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", held)


def test_random_projections_equal_the_library_join(spark):
    """The same rows as the library's own join of all pairs in shared buckets."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    from cardex.operators import search
    from cardex.queries import QUERIES

    sf = "/root/testdata/sf0.001"
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", array_to_vector(F.col("embedding").cast("array<double>")).alias("x"))
    model = BucketedRandomProjectionLSH(inputCol="x", outputCol="h", bucketLength=1.0, numHashTables=3, seed=1).fit(rows)
    near = model.approxSimilarityJoin(rows.where("vec_id % 100 = 0"), rows, float("inf"), "dist").where("datasetA.vec_id <> datasetB.vec_id")
    want = sorted(map(tuple, search.topk(near.select(F.col("datasetA.vec_id").alias("qid"), F.col("datasetB.vec_id").alias("id"), "dist"), 10).collect()))
    got = sorted(map(tuple, QUERIES["knn_mllib_lsh"](spark, sf).collect()))
    assert [r[:3] for r in got] == [r[:3] for r in want] and want
    assert [r[3] for r in got] == pytest.approx([r[3] for r in want])
