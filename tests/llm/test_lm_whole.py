"""Training reads every share of the documents."""

import numpy as np

from cardex.llm import pseudo_lm


def test_all_shares_train(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(pseudo_lm, "vocabulary", lambda docs, shape: (np.zeros(0, dtype=np.uint64), np.zeros(shape.vocabulary)))
    monkeypatch.setattr(pseudo_lm, "_train_round", lambda docs, shape, numbered, flat, part, share, *rest: seen.append((part, share)) or flat)
    pseudo_lm.train(spark.createDataFrame([(1, "a b")], "doc_id long, text string"))
    assert sorted(p for p, _ in seen) == list(range(seen[0][1])) and len({s for _, s in seen}) == 1
