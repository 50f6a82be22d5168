"""One row of each component stays, whatever the ids."""

from cardex.llm import near_dup


def test_repeated_and_null_ids(spark):
    text = [" ".join(f"{a}{i}" for i in range(60)) for a in "abc"]
    rows = [(1, text[0]), (1, text[0]), (1, text[0] + " more"), (None, text[1]), (None, text[1] + " more"), (None, text[1]), (None, text[2]), (2, ""), (3, None)]
    kept = near_dup.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.text or "")[:1] for r in kept) == ["", "", "a", "b", "c"]
