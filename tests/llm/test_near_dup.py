"""Near duplicates against all pairs; signatures against true similarity."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest

from cardex.llm import near_dup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text, width):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w)} if 0 < len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)}


def brute(rows, width, percent):
    sets = [shingles(t, width) for _, t in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted((-1 if d is None else d, len(sets[i]), -1 if (c := least.get(find(i))) is None else c) for i, (d, _) in enumerate(rows))


def corpus():
    r = random.Random(8)
    word = [f"w{i}" for i in range(300)]
    base = [[r.choice(word) for _ in range(r.choice([2, 40, 120, 300]))] for _ in range(12)]
    rows = []
    for i in range(150):
        x = list(r.choice(base))
        for _ in range(r.randint(0, max(1, len(x) // 18))):
            x[r.randrange(len(x))] = r.choice(word)
        rows.append((i + 5, " ".join(w.upper() if r.random() < 0.1 else w for w in x)))
    return [*rows, (1, None), (2, ""), (3, " \n"), (4, "One"), (300, "one"), rows[7], (None, rows[9][1]), (None, "lonely row")]


@pytest.mark.parametrize(("width", "percent", "block"), [(3, 85, 1_000_000), (5, 80, 3_000)])
def test_equals_all_pairs(spark, width, percent, block):
    rows = corpus()
    table = spark.createDataFrame([(d, t, 1, "n") for d, t in rows], "doc_id long, text string, n int, bands string")
    got = near_dup.find(table, width=width, percent=percent, block=block).collect()
    assert sorted((-1 if x.doc_id is None else x.doc_id, x.n_shingles, -1 if x.component_id is None else x.component_id) for x in got) == brute(rows, width, percent)
    kept = near_dup.keep_one(table, width=width, percent=percent, block=block)
    assert kept.columns == table.columns and kept.count() == sum(x.kept for x in got)


def test_empty(spark):
    assert near_dup.find(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_signature_estimates_similarity():
    r = np.random.default_rng(1)
    pool = r.integers(0, 1 << 62, 3000, dtype=np.uint64)
    for n, shared in ((1, 1), (10, 5), (400, 300), (1000, 850)):
        a, b = np.unique(pool[:n]), np.unique(np.concatenate([pool[:shared], pool[2000 : 2000 + n - shared]]))
        h = near_dup.superminhash(np.concatenate([a, b]), np.array([0, n, 2 * n]), 256)
        assert np.isfinite(h).all() and (np.sort(np.floor(h), axis=1)[:, 0] == 0).all()
        true = shared / (2 * n - shared)
        assert abs((h[0] == h[1]).mean() - true) < 0.12
    assert near_dup.shingle_sets(pa.array([None, "a b", "A  b\na B"]), 3)[1].tolist() == [0, 0, 1, 3]
