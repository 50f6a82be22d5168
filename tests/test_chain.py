"""Hand-made inputs, the independence of the chain from how it came to be, golden values, and plans."""

import random

import pytest
from pyspark.sql import functions as F

from cardex import plans
from cardex.functions.scratch import folder, written
from cardex.operators import baselines, chain, ingest, measures, priority, search, storm
from cardex.operators.store import Store
from cardex.queries.method import On

SF = "/root/testdata/sf0.001"
SCHEMA = "id long, v array<int>"


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def order_of(c):
    return [r.id for r in c.links().orderBy("pos").collect()]


def expected(rows, p):
    return [i for _, i in sorted((tuple(v[d] for d in p), i) for i, v in rows)]


MICRO = [(1, [3, 5]), (2, [3, 9]), (3, [7, 1])]
STEP = [(4, [3, 7]), (5, [5, 0]), (6, [7, 1])]


@pytest.mark.parametrize("how", ["window", "cogroup", "bisect"])
@pytest.mark.parametrize("splice", ["directory", "single"])
def test_micro_example(spark, how, splice):
    done = ingest.ingest_step(chain.build(frame(spark, MICRO), [0, 1]), frame(spark, STEP), how, splice)
    links = {r.id: (r.prev_id, r.next_id) for r in done.links().collect()}
    assert order_of(done) == [1, 4, 2, 5, 3, 6]
    assert links == {1: (None, 4), 4: (1, 2), 2: (4, 5), 5: (2, 3), 3: (5, 6), 6: (3, None)}


@pytest.mark.parametrize(
    "rows",
    [
        [(i, [5, (i * 7) % 4]) for i in range(8)],  # one key
        [(i, [1, 1]) for i in range(6)],  # all equal
        [(1, [-3, 0]), (2, [-3, -7]), (3, [0, 0]), (4, [2, -1])],  # negative
        [],
    ],
)
def test_special_sets(spark, rows):
    for p in ([0, 1], [1, 0]):
        c = chain.build(frame(spark, rows), p)
        assert order_of(c) == expected(rows, p)
        if rows:
            got = chain.check(c.links(), c.positions()).first()
            assert tuple(got) == (len(rows), 1, 1, 0, 0)


def test_empty_sides(spark):
    base = chain.build(frame(spark, MICRO), [0, 1])
    assert order_of(ingest.ingest_step(base, frame(spark, []))) == [1, 2, 3]
    assert order_of(ingest.ingest_step(chain.build(frame(spark, []), [0, 1]), frame(spark, STEP))) == [4, 5, 6]
    assert order_of(ingest.ingest_step(base, frame(spark, [MICRO[0], *STEP]))) == [1, 4, 2, 5, 3, 6]  # one sent again


def test_same_chain_however_it_came_to_be(spark):
    r = random.Random(3)
    rows = [(i, [r.randint(0, 3), r.randint(0, 5), r.randint(0, 9)]) for i in range(120)]
    p, want = [2, 0, 1], expected(rows, [2, 0, 1])
    base, rest = frame(spark, rows[:70]), rows[70:]
    stored = chain.build(base, p)
    for cut in ([rest], [rest[:20], rest[20:]], [rest[30:], rest[:30]]):
        c = stored
        for part in cut:
            done = ingest.ingest_step(c, frame(spark, part))
            c = chain.Chain(written(done.nodes), written(done.directory), p)
        assert order_of(c) == want
    for how in ("task", "bisect"):
        assert order_of(baselines.sequential(stored, frame(spark, rest), how)) == want
    for options in ({"r": 2}, {"r": 3}, {"max_rows": 5}):
        assert order_of(chain.build(frame(spark, rows), p, **options)) == want
    assert [x.id for x in chain.rank_by_pointers(chain.build(frame(spark, rows), p).links(), written).orderBy("pos").collect()] == want


@pytest.mark.parametrize(
    ("name", "first", "last", "total"),
    [
        ("E64", [187, 346, 192, 182], 167, 31380622),
        ("DOC27", [13, 53, 90, 105], 5, 1970205),
        ("ORD5", [652, 1475, 123, 1207], 1072, 468539156),
        ("PAG5", [35, 2, 45, 11], 43, 29674),
    ],
)
def test_golden_chains(spark, name, first, last, total):
    on = On(spark, SF, name)
    rows = [(r.id, r.pos) for r in ingest.ingest_step(on.stored, on.storm).links().orderBy("pos").collect()]
    assert [i for i, _ in rows[:4]] == first and rows[-1][0] == last and sum(pos * (i % 1000) for i, pos in rows) == total


def test_search_is_exact_with_a_wide_window_and_recall_never_falls(spark):
    on = On(spark, SF, "PAG5")
    c = chain.Chain(written(on.chain.nodes), written(on.chain.directory), on.p)
    asked = written(on.first_queries(10))
    truth = written(baselines.brute_force(on.desc, asked, 5))
    got = [measures.recall(search.search(c, asked, w, 5), truth).first().recall for w in (2, 5, 10, 60)]
    assert got == sorted(got) and got[-1] == 1.0


def test_schedules_sum_to_their_size(spark):
    for shape in storm.SHAPES:
        for size, seconds in ((0, 60), (7, 60), (100, 60), (3000, 300)):
            rows = storm.schedule(spark, shape, seconds, size).collect()
            assert len(rows) == seconds and sum(r.n for r in rows) == size and min(r.n for r in rows) >= 0
    spread = {s: storm.rate_stats(storm.schedule(spark, s, 60, 3000)).first().std_over_mean for s in storm.SHAPES}
    assert spread["log"] < spread["random"] < spread["exp"] < spread["normal"]


def test_steps_cover_the_storm_once(spark):
    on = On(spark, SF, "ORD5")
    steps = storm.assign_steps(on.storm, storm.schedule(spark, "normal", 60, on.storm), 10).collect()
    assert len({r.id for r in steps}) == len(steps) == on.storm.count()
    assert [r.sec for r in sorted(steps, key=lambda r: r.id)] == sorted(r.sec for r in steps)


def test_store_versions_and_replays(spark):
    on = On(spark, SF, "PAG5")
    store = Store(spark, folder(spark, "store"), buckets=2)
    store.write_base(on.stored)
    halves = [on.storm.where(F.col("id") % 10 == x) for x in (4, 9)]
    for step, part in ((0, halves[0]), (1, halves[1]), (0, halves[0])):
        store.commit(step, chain.keyed(part, on.p))
    want = order_of(on.chain)
    assert store.steps() == [0, 1] and order_of(store.chain()) == want
    assert store.chain(version=0).nodes.count() == on.base.count() + halves[0].count()
    pk = chain.keyed(on.base, on.p).first().pk
    assert store.segment([pk]).count() == chain.keyed(on.desc, on.p).where(F.col("pk") == pk).count()
    store.compact()
    assert store.steps() == [] and order_of(store.chain()) == want


def test_priority_is_a_permutation_and_ties_go_to_the_lower_dimension(spark):
    d = frame(spark, [(i, [i % 3, i % 5, 7, (i * 2) % 5]) for i in range(30)])
    vc = priority.value_cardinality(d)
    assert priority.order(vc) == [1, 3, 0, 2] and priority.order(vc, "vc_asc") == [2, 0, 1, 3]
    assert sorted(priority.order(vc, "hash")) == [0, 1, 2, 3] == priority.order(vc, "identity")


def test_plans_hold_at_scale(spark):
    on = On(spark, SF, "LIN6")
    done = ingest.ingest_step(on.stored, on.storm)
    asked = on.first_queries(5)
    for df in (on.chain.positions(), done.nodes, search.candidates(on.chain, search.locate(on.chain, asked), 10)):
        assert not plans.forbidden(df)
    # only tables with one row for each segment (or the five queries) may meet in one task
    text = plans.explained(on.stored.nodes)
    assert "SinglePartition" not in text
    pruned = spark.read.parquet(f"{SF}/lineitem.parquet").where("l_quantity > 45").select("l_orderkey", "l_quantity")
    assert "GreaterThan(l_quantity" in plans.pushed_filters(pruned)[0] and "l_tax" not in plans.read_columns(pruned)[0]
