"""Retrieval by block-max WAND equals scoring everything; leaks are found, other documents left alone."""

import random

from cardex.llm import decontam


def items(r, word, n=40):
    return [(i, " ".join(r.choice(word) for _ in range(r.choice([3, 20, 40, 70, 150]))).capitalize() + ". " + " ".join(r.choice(word) for _ in range(6)) + ".") for i in range(n)]


def test_search_equals_full_scoring():
    r = random.Random(3)
    word = [f"w{i}" for i in range(60)]
    for index in decontam.indexes(items(r, word), 5):
        for threshold in (0.05, 0.3, 0.6):
            for _ in range(40):
                terms = sorted(r.sample(range(len(index.places)), min(len(index.places), r.randint(1, 40))))
                score = [0.0] * len(index.items)
                for t in terms:
                    for p, g in zip(index.places[t], index.impacts[t]):
                        score[p] += g
                assert sorted(index.search(terms, threshold)) == [i for i, s in enumerate(score) if s >= threshold - 1e-9 and s > 0]


def test_leaks_are_found(spark):
    r = random.Random(4)
    word = [f"w{i}" for i in range(3000)]
    bench = items(r, word, 30)
    rows, want = [], {}
    for i in range(120):
        filler = [r.choice(word) for _ in range(r.choice([0, 10, 500, 2000]))]
        want[i] = set()
        if i % 3 == 0:
            number, text = r.choice(bench)
            cut = r.randint(0, len(filler))
            filler[cut:cut] = (text.upper() if i % 2 else text).split()
            want[i] = {number}
        rows.append((i, " ".join(w + r.choice(["", ",", "###"]) if i % 5 == 0 else w for w in filler), "x"))
    rows += [(500, None, "x"), (501, "", "x"), rows[0], (None, rows[3][1], "x")]
    table = spark.createDataFrame(rows, "doc_id long, text string, item_ids string")
    bench_table = spark.createDataFrame([*bench, (90, None), (91, ""), (None, "some words")], "item_id long, text string")
    for size in (1 << 20, 2000):
        got = decontam.find(table, bench_table, index_bytes=size).collect()
        assert len(got) == len(rows)
        for x in got:
            assert set(x.item_ids) == want.get(3 if x.doc_id is None else x.doc_id, set())
        left = decontam.clean(table, bench_table, index_bytes=size)
        assert left.columns == table.columns and left.count() == sum(not x.contaminated for x in got)
    assert decontam.find(table, bench_table.where("false")).where("contaminated").count() == 0
    assert decontam.find(table.where("false"), bench_table).count() == 0
