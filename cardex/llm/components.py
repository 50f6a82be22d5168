"""Connected components of a link table by alternating star contractions; DataFrame operations only.

In a large star every larger neighbour of a node is linked to the least of the neighbourhood; in a small star every
smaller one is. Repeating both leaves one star for each component, around its least node, in a logarithmic number of
rounds. Least neighbours are pre-aggregated before the shuffle; nothing but whether all are stars reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def components(links: DataFrame, label: str = "components") -> DataFrame:
    """(node, component) for every node of ``links (a, b)``; ``component`` is the least node reachable.

    Links of a node with itself, repeated links and either direction are fine; null ends are dropped.
    """
    edges = links.select("a", "b").where("a IS NOT NULL AND b IS NOT NULL AND a <> b")
    first = F.col("a") > F.col("b")
    edges = written(edges.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("b")).distinct(), label)
    while True:
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.when(F.col("m") < F.col("u"), F.col("m")).otherwise(F.col("u")).alias("m"))
        large = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        nearest = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(nearest, "u")
        small = small.where(F.col("v") != F.col("m")).select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(nearest.select(F.col("u").alias("a"), F.col("m").alias("b")))
        edges = written(small.distinct(), label)
        # done when all that is left are stars: every node has one parent, and no parent has one
        ends = edges.select(F.col("a").alias("x"), F.lit(1).alias("child"), F.lit(0).alias("parent")).unionByName(edges.select(F.col("b").alias("x"), F.lit(0).alias("child"), F.lit(1).alias("parent")))
        if ends.groupBy("x").agg(F.sum("child").alias("c"), F.max("parent").alias("p")).where("c > 1 OR (c = 1 AND p = 1)").isEmpty():
            break
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
