"""Search: find a query's place, take its neighbours on both sides, measure them, keep the nearest."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import keys
from .chain import Chain

#: Wanted positions (queries times window) sent to every task at most; more are met by a shuffle.
BROADCAST_POSITIONS = 5_000_000


def locate(chain: Chain, queries: DataFrame, indexed: bool = True) -> DataFrame:
    """``qid, qvp, pos_q`` of queries ``id, v``: own position if indexed, else the number of strictly smaller rows.

    Queries meet only the segments of their keys; ranks come from a running count there, offsets from the directory.
    """
    rows = chain.keyed(queries)
    tie = F.col("id") if indexed else F.lit(-(1 << 63)).cast("long")
    asked = rows.select(F.col("id").alias("qid"), "vp", "seg", tie.alias("tie"), F.lit(0).alias("stored"))
    near = chain.nodes.join(rows.select("seg").distinct(), "seg", "left_semi")
    both = asked.unionByName(near.select(F.lit(None).cast("long").alias("qid"), "vp", "seg", F.col("id").alias("tie"), F.lit(1).alias("stored")))
    inside = Window.partitionBy("seg").orderBy("vp", "tie", "stored").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    counted = both.withColumn("smaller", F.sum("stored").over(inside)).where("stored = 0")
    # offset of a key's segment, stored or not: rows in segments before it
    known = chain.directory.select("seg", "n").unionByName(rows.select("seg").distinct().select("seg", F.lit(0).cast("long").alias("n")))
    per = known.groupBy("seg").agg(F.sum("n").alias("n"))
    offsets = per.select("seg", F.coalesce(F.sum("n").over(Window.orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("off"))
    return counted.join(offsets, "seg").select("qid", F.col("vp").alias("qvp"), (F.col("off") + F.col("smaller")).cast("long").alias("pos_q"))


def windowed(located: DataFrame, w: int, indexed: bool = True) -> DataFrame:
    """``qid, qvp, pos, side`` of the w places before and the w after; an indexed query is not its own neighbour."""
    first = F.col("pos_q") + (1 if indexed else 0)
    before, after = F.sequence(F.col("pos_q") - w, F.col("pos_q") - 1), F.sequence(first, first + w - 1)
    tagged = lambda a, side: F.transform(a, lambda x: F.struct(x.alias("pos"), F.lit(side).alias("side")))
    return located.select("qid", "qvp", F.explode(F.concat(tagged(before, "before"), tagged(after, "after"))).alias("at")).select("qid", "qvp", "at.pos", "at.side")


def candidates(chain: Chain, located: DataFrame, w: int, indexed: bool = True) -> DataFrame:
    """``qid, qvp, id, vp, pos, side``: an equi join on positions, not a range condition."""
    wanted = windowed(located, w, indexed).where("pos >= 0")
    few = located.count() * 2 * w <= BROADCAST_POSITIONS
    return chain.positions().select("id", "vp", "pos").join(F.broadcast(wanted) if few else wanted, "pos").select("qid", "qvp", "id", "vp", "pos", "side")


def distances(found: DataFrame, metric: str = "l2") -> DataFrame:
    return found.select("qid", "id", keys.distance(F.col("qvp"), F.col("vp"), metric).alias("dist"))


def topk(measured: DataFrame, k: int) -> DataFrame:
    """``qid, rnk, id, dist``; ties by smaller id. Spark prunes to k rows a query before the shuffle."""
    best = Window.partitionBy("qid").orderBy("dist", "id")
    return measured.withColumn("rnk", F.row_number().over(best)).where(F.col("rnk") <= k).select("qid", F.col("rnk").cast("long").alias("rnk"), "id", "dist")


def search(chain: Chain, queries: DataFrame, w: int, k: int, metric: str = "l2", indexed: bool = True, tasks: int | None = None) -> DataFrame:
    """The k nearest among the 2w neighbours of each query; ``tasks`` deals candidates out to that many tasks."""
    found = candidates(chain, locate(chain, queries, indexed), w, indexed)
    if tasks is not None:
        found = found.repartition(tasks)
    return topk(distances(found, metric), k)
