"""Arrival schedules of a storm, its cutting into steps, and rate statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

FRAMES = (60, 120, 180, 240, 300)
SHAPES = ("log", "random", "exp", "normal")


def weight(shape: str, t: Column, frame: int) -> Column:
    """Relative rate at second ``t``; parameters chosen so that the spread over the mean matches the published table."""
    if shape == "log":
        return F.log(t + F.lit(2.0))
    if shape == "random":
        return F.lit(0.4) + F.lit(1.2) * (((t.cast("long") + 1) * F.lit(2654435761)) % F.lit(1000003)).cast("double") / F.lit(1000003.0)
    if shape == "exp":
        return F.exp(F.lit(-4.0) * (t + F.lit(0.5)) / F.lit(float(frame)))
    if shape == "normal":
        x = (t + F.lit(0.5)) / F.lit(float(frame)) - F.lit(0.5)
        return F.exp(-(x * x) / F.lit(2 * 0.095**2))
    raise ValueError(f"no shape {shape}")


def schedule(spark: SparkSession, shape: str, frame: int, size: DataFrame | int) -> DataFrame:
    """``sec, n, upto``: rows arriving in each second and up to it; the sum is exactly the storm's size. ``frame`` rows, one task."""
    seconds = spark.range(frame).select(F.col("id").cast("int").alias("sec"))
    sized = seconds.withColumn("size", F.lit(size).cast("long")) if isinstance(size, int) else seconds.crossJoin(F.broadcast(size.agg(F.count("*").alias("size"))))
    weighed = sized.withColumn("w", weight(shape, F.col("sec"), frame))
    upto = Window.orderBy("sec").rowsBetween(Window.unboundedPreceding, 0)
    share = F.sum("w").over(upto) / F.sum("w").over(Window.orderBy("sec").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    total = F.when(F.col("sec") == frame - 1, F.col("size")).otherwise(F.floor(F.round(F.col("size") * share, 6)))
    counted = weighed.select("sec", total.cast("long").alias("upto"))
    return counted.select("sec", (F.col("upto") - F.coalesce(F.lag("upto").over(Window.orderBy("sec")), F.lit(0))).alias("n"), "upto")


#: Ranks of one cell, by which ranks meet the seconds they arrive in.
CELL = 1024


def cells_of(plan: DataFrame) -> DataFrame:
    """``sec, lo, hi, cell``: each second once for every cell of ranks that it touches; (rows of the storm) / ``CELL`` + seconds."""
    bounds = plan.where("n > 0").select("sec", (F.col("upto") - F.col("n")).alias("lo"), F.col("upto").alias("hi"))
    return bounds.select("sec", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / CELL), F.floor((F.col("hi") - 1) / CELL))).alias("cell"))


def assign_steps(storm: DataFrame, plan: DataFrame, length: int = 1) -> DataFrame:
    """``storm`` with ``sec`` and ``step``: the row of rank k by id arrives in the first second whose running count exceeds k.

    Ranks are found in two levels (a count for each range of ids, then a rank inside), so no window spans the storm.
    """
    ranks = ranked_by_id(storm)
    met = ranks.withColumn("cell", F.floor(F.col("k") / CELL)).join(F.broadcast(cells_of(plan)), "cell").where("k >= lo AND k < hi")
    return met.select(*storm.columns, "sec", F.floor(F.col("sec") / length).cast("int").alias("step"))


def ranked_by_id(storm: DataFrame, cells: int = 256) -> DataFrame:
    """``storm`` with ``k``, the 0-based rank by id, in two levels: equal-depth ranges of ids from a sketch, then windows inside."""
    cuts = storm.agg(F.percentile_approx("id", [i / cells for i in range(1, cells)], 10_000).alias("cuts"))
    with_cell = storm.crossJoin(F.broadcast(cuts)).withColumn("c", F.aggregate(F.coalesce("cuts", F.array().cast("array<long>")), F.lit(0), lambda n, x: n + (x < F.col("id")).cast("int"))).drop("cuts")
    counts = with_cell.groupBy("c").agg(F.count("*").alias("n"))
    before = counts.select("c", F.coalesce(F.sum("n").over(Window.orderBy("c").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy("c").orderBy("id")) - 1
    return with_cell.withColumn("k", inside).join(F.broadcast(before), "c").withColumn("k", (F.col("k") + F.col("before")).cast("long")).drop("c", "before")


def rate_stats(plan: DataFrame) -> DataFrame:
    """Mean and population spread of the rate over all seconds, silent ones included, and peak and spread over the mean."""
    return plan.agg(
        F.sum("n").alias("size"),
        F.round(F.avg("n"), 6).alias("mean_rate"),
        F.round(F.stddev_pop("n"), 6).alias("std_rate"),
        F.max("n").alias("peak"),
        F.round(F.stddev_pop("n") / F.avg("n"), 6).alias("std_over_mean"),
        F.round(F.max("n") / F.avg("n"), 6).alias("peak_over_mean"),
    )
