"""Blocks and shards that follow the corpus, rows that tie, and carried columns of clashing names."""

import pytest

from cardex.llm import mixing


def test_powers():
    assert [mixing.power(x, 4, 64) for x in (0, 4, 5, 33, 1000)] == [4, 4, 8, 64, 64]


def test_shards_follow_the_words(spark, monkeypatch):
    monkeypatch.setattr(mixing, "SHARD_WORDS", 50)
    monkeypatch.setattr(mixing, "BLOCK_WORDS", 5)
    docs = spark.createDataFrame([(i, f"s{i % 3}", "w " * (i % 7), i) for i in range(600)], "doc_id long, source string, text string, block int")
    mix = mixing.plan(docs, carry=("text", "block"))
    assert mix.shards == 64 and mix.quotas.select("shard").distinct().count() == 64
    drawn = mixing.shuffled(mix).collect()
    assert all(r.block == r.doc_id for r in drawn)
    whole = {r.doc_id: r.taken for r in mix.documents.collect()}
    seen = {}
    for r in drawn:
        seen[r.doc_id] = seen.get(r.doc_id, 0) + len(r.text.split())
    assert seen == {d: n for d, n in whole.items() if n}


def test_rows_of_one_id_and_reserved_names(spark):
    rows = [(1, "a", "x y z"), (1, "a", "p q r"), (2, "b", "w " * 9)]
    kind = "doc_id long, source string, text string"
    one, two = (sorted((r.doc_id, r.text) for r in mixing.shuffled(mixing.plan(spark.createDataFrame(x, kind), carry=("text",))).collect()) for x in (rows, rows[::-1]))
    assert one == two
    with pytest.raises(ValueError, match="carried"):
        mixing.plan(spark.createDataFrame(rows, kind), carry=("size",))
