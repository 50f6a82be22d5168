"""Measures: what is rounded, and when."""

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cardex.operators import measures, storm


def test_backlog_rounds_once(spark):
    """0.12345 is 0.123; by way of 0.1235 it would be 0.124."""
    work = spark.createDataFrame([(0, 0.12345)], "sec int, cost double")
    assert [tuple(r) for r in measures.backlog(work, 0.0, 3).collect()] == [(0, 0.123, 0.123)]
    assert [tuple(r) for r in measures.backlog(work, 0.0).collect()] == [(0, 0.1235, 0.1235)]


def test_all_cells_at_once_equal_each_alone(spark):
    """Several schedules and numbers of tasks in one plan; no schedule is met row by row, each as long as the storm."""
    base = spark.range(5000).select("id", (F.col("id") % 11).alias("pk"))
    arriving = storm.ranked_by_id(spark.range(5000, 8000).select("id", (F.col("id") % 13).alias("pk")))
    cells, seen = [("log", 60), ("normal", 7)], []
    for shape, frame in cells:
        steps = storm.assign_steps(arriving.drop("k"), storm.schedule(spark, shape, frame, 3000))
        seen += [(shape, frame, m, measures.modelled_isf(base, steps, 5, m).first().isf) for m in (1, 40)]
    plans = [storm.cells_of(storm.schedule(spark, s, f, 3000)).select(F.lit(s).alias("shape"), F.lit(f).alias("frame"), "sec", "lo", "hi", "cell") for s, f in cells]
    plans = reduce(DataFrame.unionByName, plans)
    assert plans.count() <= sum(f + 4 for _, f in cells)
    got = measures.cell_costs(base, arriving, plans, 5, (1, 40))
    assert sorted(map(tuple, got.collect())) == sorted(seen)
