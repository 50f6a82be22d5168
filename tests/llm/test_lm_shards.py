"""The language model follows from the rows alone, and tells the words of a bucket apart."""

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from cardex.llm import pseudo_lm
from cardex.llm.common import Words


def test_partitions_make_no_difference(spark):
    part = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    shape = pseudo_lm.Shape(classes=16, members=16)
    two, seven = (pseudo_lm.train(part.repartition(n), shape=shape, shard_tokens=20_000, words=True) for n in (2, 7))
    assert np.array_equal(two.numbered, seven.numbered) and np.array_equal(two.parts, seven.parts)
    assert np.abs(two.flat - seven.flat).max() < 1e-4
    far = pseudo_lm.score(part, two).alias("a").join(pseudo_lm.score(part, seven).alias("b"), "doc_id").agg(F.max(F.abs(F.col("a.mean_log_prob") - F.col("b.mean_log_prob"))))
    assert far.first()[0] < 1e-3


def test_parts_of_a_bucket_sum_to_one_and_follow_counts(spark):
    rows = [(i, "the the the of " + f"rare{i} " * (1 + i % 3)) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    shape = pseudo_lm.Shape(classes=2, members=2)
    numbered, counts, rest = pseudo_lm.vocabulary(docs, shape)
    parts = pseudo_lm.parts_of_buckets(rest, shape)
    half = shape.vocabulary // 2
    assert counts.sum() == sum(len(t.split()) for _, t in rows)
    assert np.allclose(np.exp(parts.astype(float)).reshape(-1, half).sum(axis=0), 1)
    words = Words(pa.array(["the rare1 rare2 never"]))
    token, inside = pseudo_lm.tokens(words, numbered, shape, parts)
    assert inside[0] == 0 and token[0] < half and (token[1:] >= half).all() and (inside[1:] < 0).all()
    # the score of a document is the sum over its words of what the network and the parts say
    model = pseudo_lm.train(docs, shape=shape, words=True)
    got = {r.doc_id: r for r in pseudo_lm.score(docs, model).collect()}
    net = pseudo_lm.Network(shape, model.flat)
    for i, t in rows[:5]:
        words = Words(pa.array([t]))
        token, inside = pseudo_lm.tokens(words, numbered, shape, parts)
        plain = net.log_prob(net.context(token, words.row()), token).sum() + inside.sum()
        assert got[i].n_tokens == len(t.split()) and abs(got[i].log_prob - plain) < 1e-3
