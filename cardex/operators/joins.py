"""Joins that Spark has no operator for, as compositions of ones it has."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: list[str], on: str, take: list[str]) -> DataFrame:
    """``left`` with the columns ``take`` of the latest row of ``right`` at or before it (null where there is none).

    Both sides are put in one order and the last right row is carried forward: one sort, no pairs.
    """
    item = F.struct(*take)
    a = left.withColumn("_taken", F.lit(None).cast(right.select(item.alias("x")).schema["x"].dataType)).withColumn("_side", F.lit(1))
    b = right.select(*by, on, item.alias("_taken")).withColumn("_side", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    carried = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    met = both.withColumn("_taken", F.last("_taken", ignorenulls=True).over(carried)).where("_side = 1")
    return met.select(*left.columns, *[F.col(f"_taken.{t}").alias(t) for t in take if t not in left.columns])


def interval_join(left: DataFrame, right: DataFrame, by: list[str], on: str, width: int) -> DataFrame:
    """Pairs (as ``l`` and ``r``) with equal ``by`` and ``on`` at most ``width`` apart: an equi join on buckets of that width."""
    bucket = F.floor(F.col(on) / width)
    a = left.withColumn("_b", bucket).alias("l")
    b = right.withColumn("_b", F.explode(F.array(bucket - 1, bucket, bucket + 1))).alias("r")
    same = F.col("l._b") == F.col("r._b")
    for c in by:
        same = same & (F.col(f"l.{c}") == F.col(f"r.{c}"))
    return a.join(b, same).where(F.abs(F.col(f"l.{on}") - F.col(f"r.{on}")) <= width)


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, spread: Column) -> DataFrame:
    """Inner join in which a hot key of ``left`` is dealt over ``salts`` tasks; ``right`` is repeated for each salt.

    Both sides are shuffled: the planner judges ``right`` by its size before it is repeated, and would send all of it to every task.
    """
    a = left.withColumn("_salt", F.pmod(spread, F.lit(salts)).cast("int"))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b.hint("merge"), [key, "_salt"]).drop("_salt")
