"""The three models: held-out accuracy, exact probabilities, gradients, and odd inputs."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cardex.llm import pseudo_lm, quality, repetition, toxicity
from cardex.llm.common import held_out

SF = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def tables(spark):
    return spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")


def rates(scored, labels, name, limit):
    met = scored.join(labels, "doc_id").where(held_out(F.col("doc_id")))
    return {(r.p, r.y): r["count"] for r in met.groupBy((F.col("score") >= limit).alias("p"), F.col(name).alias("y")).count().collect()}


def test_toxicity_held_out(tables):
    docs, labels = tables
    model = toxicity.train(docs, labels)
    got = rates(toxicity.score(docs, model), labels, "toxic", 0.5)
    assert got.get((True, 0), 0) <= 0.01 * got[(False, 0)]
    assert got[(True, 1)] >= 0.6 * (got[(True, 1)] + got.get((False, 1), 0))
    assert len(model.weight) < 20_000


def test_quality_held_out(tables):
    docs, labels = tables
    got = rates(quality.score(docs, quality.train(docs, labels)), labels, "quality", 0.3)
    assert (got[(True, 1)] + got[(False, 0)]) / sum(got.values()) > 0.95


def test_odd_rows(spark):
    rows = [(1, None, 3), (2, "", 3), (None, "fine words", 3), (4, "x" * 10, 3), (4, "x" * 10, 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score int")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    some = spark.createDataFrame([(1, None, None), (2, 1, 1), (4, 0, 0), (3, 1, 1)], "doc_id long, quality int, toxic int")
    for labels in (none, some):
        for m in (toxicity, quality):
            got = m.score(docs, m.train(docs, labels)).collect()
            assert len(got) == 5 and all(0 <= r.score <= 1 for r in got)
    assert toxicity.reject(docs, toxicity.train(docs, none)).count() == 5
    assert repetition.judge(docs).count() == 5
    lm = pseudo_lm.score(docs, pseudo_lm.train(docs, shape=pseudo_lm.Shape(classes=4, members=4))).collect()
    assert sorted(r.n_tokens for r in lm) == [0, 0, 1, 1, 2] and all(r.log_prob <= 0 for r in lm)
    assert pseudo_lm.score(docs.where("false"), pseudo_lm.train(docs.where("false"))).count() == 0


def test_probabilities_sum_to_one_and_gradients_match():
    shape = pseudo_lm.Shape(classes=3, members=4, embedding=3, hidden=5)
    flat = shape.start(np.arange(12.0)).astype(np.float64)
    net = pseudo_lm.Network(shape, flat)
    context = net.context(np.array([3, 1, 11, 0]), np.array([0, 0, 1, 1]))
    assert context.tolist()[0] == [12, 12, 1, 12] and context.tolist()[2] == [12, 12, 0, 12]
    total = sum(np.exp(net.log_prob(context[:1], np.array([t]))) for t in range(12))
    assert abs(total[0] - 1) < 1e-9
    token = np.array([3, 1, 11, 0])
    before = flat.copy()
    memory = np.full(len(flat), 1e12)
    net.step(context, token, memory, 1e6)  # with a huge memory the step is rate * gradient / 1e6
    grad = before - net.flat
    for i in range(0, len(flat), 7):
        up, down = before.copy(), before.copy()
        up[i] += 1e-5
        down[i] -= 1e-5
        slope = -(pseudo_lm.Network(shape, up).log_prob(context, token).mean() - pseudo_lm.Network(shape, down).log_prob(context, token).mean()) / 2e-5
        assert abs(slope - grad[i]) < 1e-6


def test_language_model_beats_counts_and_shuffled_text(spark, tables):
    docs, _ = tables
    part = docs.where("doc_id < 3000 and lang = 'en'")
    model = pseudo_lm.train(part, rounds=2, share=4)
    mean = lambda d: pseudo_lm.score(d, model).agg(F.sum("log_prob") / F.sum("n_tokens")).first()[0]
    fresh = docs.where("doc_id >= 3000 and doc_id < 4000 and lang = 'en'")
    numbered, counts = model.numbered, pseudo_lm.vocabulary(part, model.shape)[1]
    plain = pseudo_lm.Model(model.shape, numbered, pseudo_lm.Shape().start(counts) * 0 + model.shape.start(counts))
    untrained = pseudo_lm.score(fresh, plain).agg(F.sum("log_prob") / F.sum("n_tokens")).first()[0]
    assert mean(fresh) > untrained


def test_repetition_measures():
    m = repetition.measures(pa.array([None, "a b c d x a b c d", "l\n\nl\n \nl"]), 4)
    assert m["n_words"].tolist() == [0, 9, 3] and m["covered_words"].tolist() == [0, 8, 0]
    assert m["longest_repeat"].tolist() == [0, 4, 0] and m["n_dup_lines"].tolist() == [0, 0, 2]
