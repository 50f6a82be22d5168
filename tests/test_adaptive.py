"""Chains whose large segments are cut further, one job an image, the store's states and reads, and Spark's own counts."""

import random

from cardex.functions.scratch import folder, written
from cardex.operators import baselines, chain, ingest, measures, search
from cardex.operators.store import Store

ROWS = [(i, [r.choice([7, 7, 7, 1, 2]), r.randint(0, 2), r.randint(0, 9)]) for r in [random.Random(5)] for i in range(160)]
WANT = [i for i, v in sorted(ROWS, key=lambda x: (x[1], x[0]))]


def frame(spark, rows):
    return spark.createDataFrame(rows, "id long, v array<int>")


def order_of(c):
    return [r.id for r in c.links().orderBy("pos").collect()]


def test_steps_and_searches_of_a_deepened_chain(spark):
    base, arriving = ROWS[:100], ROWS[100:]
    stored = chain.build(frame(spark, base), [0, 1, 2], max_rows=8)
    assert stored.hot and len({len(r.seg) for r in stored.directory.collect()}) > 1
    assert order_of(ingest.ingest_step(stored, frame(spark, arriving))) == WANT
    steps = spark.createDataFrame([(i, v, i % 4) for i, v in arriving], "id long, v array<int>, step int")
    assert order_of(ingest.ingest_storm(stored, steps, written, fold_every=3)) == WANT
    assert order_of(baselines.sequential(stored, frame(spark, arriving))) == WANT
    got = {r.qid: r.pos_q for r in search.locate(stored, frame(spark, arriving), indexed=False).collect()}
    assert got == {i: sum(w < v for _, w in base) for i, v in arriving}


def test_one_job_an_image(spark):
    stored = chain.build(frame(spark, ROWS[:150]), [0, 1, 2])
    stored = chain.replace(stored, nodes=written(stored.nodes), directory=written(stored.directory))
    assert order_of(baselines.sequential(stored, frame(spark, ROWS[150:153]), "job", written)) == [i for i in WANT if i < 153]


def test_store_keeps_prefixes_and_states(spark):
    store = Store(spark, folder(spark, "store"), buckets=4)
    store.write_base(chain.build(frame(spark, ROWS[:100]), [0, 1, 2], max_rows=8))
    store.commit(0, store.keyed(frame(spark, ROWS[100:130])))
    store.commit(1, store.keyed(frame(spark, ROWS[90:])))  # ten stored, thirty sent again
    assert order_of(store.chain()) == WANT and store.rows().count() == len(ROWS)
    # a writer that stopped before its rename leaves a file that nobody reads
    fs, at = store._fs()
    fs.create(at(f"{store.path}/state-{store._latest() + 1}.json.new"), True).close()
    assert store.steps() == [0, 1]
    keys = store.keyed(frame(spark, [(1000, [1, 0, 0])]))
    assert {r.pk for r in store.segments(keys).collect()} == {1}
    store.compact()
    assert order_of(store.chain()) == WANT and store.steps() == []


def test_counts_of_spark(spark):
    got = measures.spark_costs(spark, lambda: spark.range(1000).repartition(5).count())
    assert got["tasks"] > 0 and got["shuffle_write_mb"] > 0 and got["spill_mb"] == 0
