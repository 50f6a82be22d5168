"""Substring removal and suffix sorting against brute force."""

import hashlib
import random
from collections import Counter

import pytest

from cardex.llm import doubling, repetition, suffix_dedup
from cardex.llm.suffix_groups import suffix_array

SCHEMA = "doc_id long, text string, body string, key long"


def texts() -> list[tuple]:
    r = random.Random(5)
    word = [f"w{i}" for i in range(40)]
    shared = " ".join(r.choice(word) for _ in range(60))
    out = [None, "", " \t\n", "one", "ab " * 90, "x" * 70, "x" * 70, shared, shared]
    for _ in range(40):
        own = " ".join(r.choice(word) + str(r.randint(0, 9)) for _ in range(r.randint(0, 50)))
        a, b = sorted(r.sample(range(0, 61), 2))
        out.append(f"{own} {' '.join(shared.split()[a:b])}\n{own[:30]} ß é {r.randint(0, 5)}")
    rows = [(i, t, "clash", 7) for i, t in enumerate(out)]
    return [*rows, rows[-1], rows[-1], (None, shared, None, None)]


def covered(units: list, window: int) -> list[set[int]]:
    seen = Counter(tuple(u[i : i + window]) for u in units for i in range(len(u) - window + 1))
    return [{j for i in range(len(u) - window + 1) if seen[tuple(u[i : i + window])] > 1 for j in range(i, i + window)} for u in units]


@pytest.mark.parametrize("window", [8, 17])
def test_doubling_equals_brute_force(spark, window):
    rows = texts()
    units = [(t or "").encode().split() for _, t, *_ in rows]
    want = sorted((d, len(u), len(c), hashlib.sha256(b" ".join(w for i, w in enumerate(u) if i not in c)).hexdigest()) for (d, *_), u, c in zip([(-1 if r[0] is None else r[0],) for r in rows], units, covered(units, window)))
    got = doubling.remove(spark.createDataFrame(rows, SCHEMA), window=window).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in got) == want


@pytest.mark.parametrize("group_bytes", [1 << 20, 0])
def test_suffix_removal_equals_brute_force(spark, group_bytes):
    rows, window = texts(), 40
    units = [list((t or "").encode()) for _, t, *_ in rows]
    want = []
    for (d, *_), u, c in zip(rows, units, covered(units, window)):
        spans = sum(i in c and i - 1 not in c for i in range(len(u)))
        want.append((-1 if d is None else d, len(u), len(c), spans, hashlib.sha256(bytes(x for i, x in enumerate(u) if i not in c)).hexdigest()))
    got = suffix_dedup.remove(spark.createDataFrame(rows, SCHEMA), window=window, group_bytes=group_bytes).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == sorted(want)


def test_empty_tables(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert doubling.remove(none).count() == suffix_dedup.remove(none).count() == repetition.judge(none).count() == 0


def test_suffix_array_is_sorted():
    r = random.Random(1)
    for _ in range(500):
        x = [r.randint(0, r.choice([1, 2, 5])) for _ in range(r.randint(0, 30))]
        assert suffix_array(x) == sorted(range(len(x)), key=lambda i: x[i:])
