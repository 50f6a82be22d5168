"""Joins: sides that grow by being repeated are shuffled, not sent to every task."""

from pyspark.sql import functions as F

from cardex.operators.joins import salted_join


def test_salted_join_repeats_nothing_to_every_task(spark, capsys):
    left = spark.range(1000).select((F.col("id") % 7).alias("k"), "id")
    right = spark.range(10).select(F.col("id").alias("k"), (F.col("id") * 2).alias("x"))
    met = salted_join(left, right, "k", 8, F.xxhash64("id"))
    met.explain()
    assert "Broadcast" not in capsys.readouterr().out
    assert met.count() == 1000 and met.where("x <> 2 * k").isEmpty()
