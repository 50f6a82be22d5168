"""Cost and accuracy measures, counted from the data; clock times live in the bench."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storm import CELL as STORM_CELL


def _log_cost(v: Column) -> Column:
    return F.when(v > 1, v * F.log2(v.cast("double"))).otherwise(F.lit(0.0))


def arrivals(base: DataFrame, storm: DataFrame) -> DataFrame:
    """``id, step, pk, v_before``: stored rows of its key that each arrival sees (base rows and earlier storm rows by id).

    Both inputs are keyed rows (``id, pk`` and, for the storm, ``step``).
    """
    stored = base.groupBy("pk").agg(F.count("*").alias("stored"))
    earlier = F.row_number().over(Window.partitionBy("pk").orderBy("id")) - 1
    return storm.withColumn("earlier", earlier).join(stored, "pk", "left").select("id", "step", "pk", (F.coalesce("stored", F.lit(0)) + F.col("earlier")).alias("v_before"))


def sequential_cost(seen: DataFrame, d: int) -> DataFrame:
    """One row: V log2 V + D over all arrivals."""
    return seen.agg(F.round(F.sum(_log_cost(F.col("v_before")) + d), 4).alias("cost"), F.count("*").alias("n_rows"))


def step_costs(base: DataFrame, storm: DataFrame, d: int, m: int) -> DataFrame:
    """``step, x, keys, stored``, the four phase terms and their sum, for each step that has rows.

    ``stored`` counts rows of the step's keys before the step: base rows and rows of earlier steps.
    """
    stored = base.groupBy("pk").agg(F.count("*").alias("stored"))
    per = storm.groupBy("step", "pk").agg(F.count("*").alias("x"))
    before = F.coalesce(F.sum("x").over(Window.partitionBy("pk").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    seen = per.withColumn("before", before).join(stored, "pk", "left").withColumn("v", F.col("before") + F.coalesce("stored", F.lit(0)))
    steps = seen.groupBy("step").agg(F.sum("x").alias("x"), F.count("*").alias("n_keys"), F.sum("v").alias("stored"))
    term = {"map1": F.col("x") * d / F.lit(float(m)), "combine": F.col("x").cast("double"), "map2": F.col("stored") / F.lit(float(m)), "reduce": F.lit(float(m))}
    costs = steps.select("step", "x", "n_keys", "stored", *[c.alias(name) for name, c in term.items()])
    return costs.withColumn("total", reduce(Column.__add__, [F.col(c) for c in term]))


def cell_costs(base: DataFrame, storm: DataFrame, plans: DataFrame, d: int, ms: Sequence[int]) -> DataFrame:
    """``shape, frame, m, isf`` of many schedules at once: the ratio of ``modelled_isf`` for each of them.

    ``storm``: keyed rows with their rank ``k``; ``plans``: ``shape, frame, sec, lo, hi, cell`` as ``storm.cells_of`` makes them, few rows,
    sent to every task. Arrivals are counted by schedule, second and key before anything is shuffled; what one-by-one insertion
    costs depends on the order of ids alone, so it is worked out once.
    """
    cell = ["shape", "frame"]
    met = storm.withColumn("cell", F.floor(F.col("k") / F.lit(STORM_CELL))).join(F.broadcast(plans), "cell").where("k >= lo AND k < hi")
    per = met.groupBy(*cell, F.col("sec").alias("step"), "pk").agg(F.count("*").alias("x"))
    before = F.coalesce(F.sum("x").over(Window.partitionBy(*cell, "pk").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    stored = base.groupBy("pk").agg(F.count("*").alias("stored"))
    seen = per.withColumn("before", before).join(stored, "pk", "left").withColumn("v", F.col("before") + F.coalesce("stored", F.lit(0)))
    steps = seen.groupBy(*cell, "step").agg(F.sum("x").alias("x"), F.sum("v").alias("stored"))
    costs = steps.withColumn("m", F.explode(F.array(*[F.lit(m) for m in ms])))
    by_m = F.col("m").cast("double")
    total = F.col("x") * d / by_m + F.col("x").cast("double") + F.col("stored") / by_m + by_m
    many = costs.groupBy(*cell, "m").agg(F.sum(total).alias("storm"))
    one = sequential_cost(arrivals(base, storm.select("id", "pk", F.lit(0).alias("step"))), d).select(F.col("cost").alias("sequential"))
    return many.crossJoin(F.broadcast(one)).select(*cell, "m", F.round(F.col("sequential") / F.col("storm"), 6).alias("isf"))


def modelled_isf(base: DataFrame, storm: DataFrame, d: int, m: int) -> DataFrame:
    """One row: modelled sequential cost, storm cost and their ratio."""
    one = sequential_cost(arrivals(base, storm), d).select(F.col("cost").alias("sequential"))
    many = step_costs(base, storm, d, m).agg(F.sum("total").alias("storm"))
    return one.crossJoin(many).select(F.round("sequential", 4).alias("sequential"), F.round("storm", 4).alias("storm"), F.round(F.col("sequential") / F.col("storm"), 6).alias("isf"))


def sequential_by_second(seen: DataFrame, d: int) -> DataFrame:
    """``step, total``: what one-by-one insertion costs for the arrivals of each step."""
    return seen.groupBy("step").agg(F.sum(_log_cost(F.col("v_before")) + d).alias("total"))


def segment_stats(base: DataFrame, storm: DataFrame) -> DataFrame:
    """V / N over the storm's keys: mean, largest, 95th percentile of the segment sizes, unseen keys counted as 0."""
    stored = base.groupBy("pk").agg(F.count("*").alias("v"))
    seen = storm.select("pk").distinct().join(stored, "pk", "left").select(F.coalesce("v", F.lit(0)).alias("v"))
    total = base.agg(F.count("*").alias("n"))
    return seen.crossJoin(F.broadcast(total)).agg(
        F.count("*").alias("n_keys"), F.round(F.avg("v"), 6).alias("mean_v"), F.max("v").alias("max_v"), F.percentile("v", F.lit(0.95)).alias("p95_v"),
        F.round(F.avg(F.col("v") / F.col("n")), 8).alias("mean_share"), F.count_if(F.col("v") == 0).alias("unseen_keys"),
    )


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of two link tables, and rows that differ in position or pointers (0 when both insertions agree)."""
    other = b.select("id", F.col("pos").alias("pos2"), F.col("prev_id").alias("prev2"), F.col("next_id").alias("next2"))
    met = a.join(other, "id", "full")
    same = F.col("pos").eqNullSafe(F.col("pos2")) & F.col("prev_id").eqNullSafe(F.col("prev2")) & F.col("next_id").eqNullSafe(F.col("next2"))
    return met.agg(F.count("*").alias("n_rows"), F.count_if(~same).alias("n_different"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: mean over queries of the share of the true k nearest that were found."""
    hit = truth.select("qid", "id").join(found.select("qid", "id", F.lit(1).alias("hit")), ["qid", "id"], "left")
    per = hit.groupBy("qid").agg((F.count("hit") / F.count("*")).alias("r"))
    return per.agg(F.count("*").alias("n_queries"), F.round(F.avg("r"), 6).alias("recall"))


def label_agreement(found: DataFrame, labels: DataFrame) -> DataFrame:
    """One row: mean share of the results that carry the query's label. ``labels``: id, label."""
    own = labels.select(F.col("id").alias("qid"), F.col("label").alias("own"))
    met = found.join(labels, "id").join(own, "qid")
    return met.groupBy("qid").agg(F.avg((F.col("label") == F.col("own")).cast("double")).alias("r")).agg(F.round(F.avg("r"), 6).alias("precision"))


def backlog(work: DataFrame, cap: float, digits: int = 4) -> DataFrame:
    """``sec, cost, backlog``: work left after each second when ``cap`` units are served in one.

    The running sum of (cost - cap) less its running least (0 at first): a queue that never serves ahead of time.
    Both are rounded once, here: a rounded number rounded again can end one off in its last digit.
    """
    upto = Window.orderBy("sec").rowsBetween(Window.unboundedPreceding, 0)
    walk = work.withColumn("s", F.sum(F.col("cost") - F.lit(cap)).over(upto))
    low = F.least(F.lit(0.0), F.min("s").over(upto))
    return walk.select("sec", F.round("cost", digits).alias("cost"), F.round(F.col("s") - low, digits).alias("backlog"))


def spark_costs(spark: SparkSession, action: Callable[[], object]) -> dict[str, float]:
    """What Spark itself counted while ``action`` ran: stages, tasks, CPU seconds, rows read, MB shuffled and spilled, and the most by one stage."""
    store, gateway = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._gateway

    def stages() -> dict[tuple[int, int], object]:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(60_000)
        found = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), None)
        each = [found.apply(i) for i in range(found.size())]
        return {(x.stageId(), x.attemptId()): x for x in each}

    before = set(stages())
    action()
    ran = [x for k, x in stages().items() if k not in before]
    total = lambda read, scale=1.0: round(sum(read(x) for x in ran) / scale, 3)
    return {
        "stages": len(ran), "tasks": int(total(lambda x: x.numCompleteTasks())), "cpu_s": total(lambda x: x.executorCpuTime(), 1e9), "rows_read": int(total(lambda x: x.inputRecords())),
        "read_mb": total(lambda x: x.inputBytes(), 1e6), "shuffle_write_mb": total(lambda x: x.shuffleWriteBytes(), 1e6), "shuffle_read_mb": total(lambda x: x.shuffleReadBytes(), 1e6),
        "spill_mb": total(lambda x: x.diskBytesSpilled(), 1e6), "most_shuffled_by_a_stage_mb": round(max([0, *(x.shuffleReadBytes() for x in ran)]) / 1e6, 3),
    }
