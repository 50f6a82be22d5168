"""Value cardinality of dimensions and the priority order made of it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def exploded(desc: DataFrame) -> DataFrame:
    return desc.select(F.posexplode("v").alias("dim", "val"))


def value_cardinality(desc: DataFrame, mode: str = "exact", rsd: float = 0.02) -> DataFrame:
    """``dim, vc``: discrete values of each dimension. Exact: values made distinct before the shuffle; approx: one sketch a dimension."""
    values = exploded(desc)
    if mode == "exact":
        return values.groupBy("dim", "val").agg(F.lit(1)).groupBy("dim").agg(F.count("*").alias("vc"))
    return values.groupBy("dim").agg(F.approx_count_distinct("val", rsd).alias("vc"))


def vc_sketch(desc: DataFrame, lg: int = 14) -> DataFrame:
    """``dim, sketch``: mergeable sketches, D of them whatever the number of rows."""
    return exploded(desc).groupBy("dim").agg(F.hll_sketch_agg("val", lg).alias("sketch"))


def vc_merge(*sketches: DataFrame) -> DataFrame:
    """Cardinalities of the union of the sketched sets."""
    whole = sketches[0]
    for s in sketches[1:]:
        whole = whole.unionByName(s)
    return whole.groupBy("dim").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("vc"))


RULES = {
    "vc_desc": lambda: [F.desc("vc"), F.asc("dim")],
    "vc_asc": lambda: [F.asc("vc"), F.asc("dim")],
    "identity": lambda: [F.asc("dim")],
    "hash": lambda: [F.md5(F.col("dim").cast("string")), F.asc("dim")],
}


def ranked(vc: DataFrame, rule: str = "vc_desc") -> DataFrame:
    """``dim, vc, rank`` (from 0) under a rule; D rows, hence one task."""
    return vc.select("dim", "vc", (F.row_number().over(Window.orderBy(*RULES[rule]())) - 1).alias("rank"))


def order(vc: DataFrame, rule: str = "vc_desc") -> list[int]:
    """The priority vector: D integers, all that leaves the cluster."""
    return [r["dim"] for r in ranked(vc, rule).orderBy("rank").collect()]


def drift(p_old: list[int], vc_new: DataFrame) -> DataFrame:
    """One row: dimensions moved, whether the first one changed, and Kendall's tau between the old order and the new."""
    new = ranked(vc_new).select("dim", F.col("rank").alias("new"))
    old = F.array_position(F.array(*[F.lit(int(d)) for d in p_old]), F.col("dim")) - 1
    both = new.withColumn("old", old.cast("int"))
    a, b = both.alias("a"), both.alias("b")
    pairs = a.join(b, F.col("a.dim") < F.col("b.dim")).select(F.signum((F.col("a.old") - F.col("b.old")) * (F.col("a.new") - F.col("b.new"))).alias("s"))
    tau = pairs.agg(F.avg("s").alias("tau"))
    moved = both.agg(F.count_if(F.col("old") != F.col("new")).alias("moved"), F.max(F.when(F.col("new") == 0, F.col("old") != 0)).alias("first_changed"))
    return moved.crossJoin(tau)  # one row by one row
