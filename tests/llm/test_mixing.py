"""Targets, quotas and draws of the mix against a plain computation."""

import random
import re

from cardex.llm import mixing

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def expected_targets(sizes: dict, weights=(5, 2, 1), share=1.5, cap=2.0) -> dict:
    order = sorted((k for k in sizes if k is not None)) + ([None] if None in sizes else [])
    w = {k: weights[i % len(weights)] for i, k in enumerate(order)}
    left, live, target = share * sum(sizes.values()), set(order), {}
    while live:
        whole = sum(w[k] for k in live)
        above = {k for k in live if left * w[k] / whole > cap * sizes[k]}
        if not above:
            return target | {k: left * w[k] / whole for k in live}
        for k in above:
            target[k] = cap * sizes[k]
        left -= sum(target[k] for k in above)
        live -= above
    return target


def rows(n=900):
    r = random.Random(2)
    sources = ["b", "a", "ä", "Z", "", None, "hot"]
    out = [(i, r.choice(sources[:6]) if r.random() < 0.6 else "hot", " ".join(["w"] * r.choice([0, 1, 3, 30, 400])) if r.random() < 0.97 else None, 1) for i in range(n)]
    return out + out[:5]


def test_targets_and_draws(spark):
    data = rows()
    mix = mixing.plan(spark.createDataFrame(data, "doc_id long, source string, text string, size int"), blocks=16, levels=3)
    sizes, by_doc = {}, {}
    for d, s, t, _ in data:
        n = len(WORD.findall(t or ""))
        sizes[s] = sizes.get(s, 0) + n
    want = expected_targets(sizes)
    got = mix.documents.collect()
    assert len(got) == len(data)
    source = {d: s for d, s, *_ in data}
    taken = dict.fromkeys(sizes, 0)
    for r in got:
        s = source[r.doc_id]
        assert r.source_size == sizes[s] and abs(r.target - want[s]) < 1e-6 and 0 <= r.taken <= 2 * r.size
        taken[s] += r.taken
    for s, n in taken.items():
        assert abs(n - want[s]) <= 1
    shards = {}
    for q in mix.quotas.collect():
        shards[q.shard] = shards.get(q.shard, 0) + q.quota
    assert len(shards) == 8 and max(shards.values()) - min(shards.values()) <= 3
    assert sum(r.words for r in mix.draws.collect()) == sum(taken.values())
    again = {(r.doc_id, r.taken) for r in mixing.plan(spark.createDataFrame(data[::-1], "doc_id long, source string, text string, size int"), blocks=16, levels=3).documents.collect()}
    assert again == {(r.doc_id, r.taken) for r in got}


def test_empty(spark):
    assert mixing.plan(spark.createDataFrame([], "doc_id long, source string, text string")).documents.count() == 0
    none = mixing.plan(spark.createDataFrame([(1, "a", None), (2, None, "")], "doc_id long, source string, text string")).documents.collect()
    assert sorted((r.doc_id, r.size, r.target, r.taken) for r in none) == [(1, 0, 0.0, 0), (2, 0, 0.0, 0)]
