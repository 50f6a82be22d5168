"""The chain: all vectors in one lexicographic order, kept as sorted segments and a directory with one row for each.

A global position is the segment's offset plus the rank inside it, so no window over all rows is planned: rows are
shuffled by segment, and only the directory is ordered as a whole.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.scratch import written
from . import priority

#: Hot prefixes sent to every task at most; beyond it the join is left to the planner.
BROADCAST_PREFIXES = 200_000
#: A segment of more rows is cut by longer prefixes unless told otherwise.
SEGMENT_ROWS = 1_000_000


def small(table: DataFrame, most: int = BROADCAST_PREFIXES) -> DataFrame:
    """``table`` (cheap to count), marked for broadcast if it has at most ``most`` rows."""
    return F.broadcast(table) if table.count() <= most else table


def keyed(desc: DataFrame, p: list[int], r: int = 1) -> DataFrame:
    """``id, vp, pk, seg``: a projection, without a shuffle."""
    vp = desc.select("id", keys.rearrange("v", p).alias("vp"))
    return vp.select("id", "vp", keys.primary("vp").alias("pk"), keys.segment("vp", r).alias("seg"))


def deepened(rows: DataFrame, hot: Sequence[DataFrame]) -> DataFrame:
    """Rows whose segments are too large moved to longer prefixes; ``hot[i]`` holds the large prefixes of length i + 1.

    Segments stay free of prefixes of each other, so they sort like their rows.
    """
    for length, prefixes in enumerate(hot, 1):
        large = small(prefixes.select(F.col("prefix").alias("_hot")))
        rows = rows.join(large, F.slice("vp", 1, length) == F.col("_hot"), "left")
        rows = rows.withColumn("seg", F.when(F.col("_hot").isNotNull() & (F.size("seg") <= length), F.slice("vp", 1, length + 1)).otherwise(F.col("seg"))).drop("_hot")
    return rows


def hot_prefixes(rows: DataFrame, max_rows: int, longest: int) -> list[DataFrame]:
    """Prefixes with over ``max_rows`` rows, by length. At most rows / max_rows of each length, so they are few."""
    found, left = [], rows
    for length in range(1, longest):
        large = left.groupBy(F.slice("vp", 1, length).alias("prefix")).agg(F.count("*").alias("n")).where(F.col("n") > max_rows)
        large = written(large, "hot")
        if large.isEmpty() and length > 1:
            break
        found.append(large)
        left = left.join(small(large.select("prefix")), F.slice("vp", 1, length) == F.col("prefix"), "left_semi")
    return found


@dataclass(frozen=True)
class Chain:
    """``nodes``: id, vp, pk, seg, rank; ``directory``: seg, n, off, head_id, tail_id; ``p``, prefix length ``r``, and the prefixes cut further (``hot``)."""

    nodes: DataFrame
    directory: DataFrame
    p: list[int]
    r: int = 1
    hot: tuple[DataFrame, ...] = ()

    def keyed(self, desc: DataFrame) -> DataFrame:
        """``id, vp, pk, seg`` of arriving rows or queries, by the segments of this chain."""
        return deepened(keyed(desc, self.p, self.r), self.hot)

    def positions(self) -> DataFrame:
        """``id, vp, pk, seg, pos``."""
        # one row a segment on one side: nodes lie by segment already, and the planner knows whether the directory is small
        return self.nodes.join(self.directory.select("seg", "off"), "seg").select("id", "vp", "pk", "seg", (F.col("off") + F.col("rank")).alias("pos"))

    def links(self) -> DataFrame:
        """``id, pos, prev_id, next_id``; only the rows at the edges of a segment look at the directory."""
        whole = Window.orderBy("seg")
        edges = self.directory.select("seg", "off", F.lag("tail_id").over(whole).alias("before"), F.lead("head_id").over(whole).alias("after"))
        inside = Window.partitionBy("seg").orderBy("rank")
        near = self.nodes.select("id", "seg", "rank", F.lag("id").over(inside).alias("p"), F.lead("id").over(inside).alias("n"))
        met = near.join(edges, "seg")
        return met.select("id", (F.col("off") + F.col("rank")).alias("pos"), F.coalesce("p", "before").alias("prev_id"), F.coalesce("n", "after").alias("next_id"))


def directory(nodes: DataFrame) -> DataFrame:
    """One row for each segment, with its offset; the running sum sees segments, never rows."""
    at = F.struct("vp", "id")
    per = nodes.groupBy("seg").agg(F.count("*").alias("n"), F.min(at).alias("head"), F.max(at).alias("tail"))
    return spliced(per.select("seg", "n", F.col("head.id").alias("head_id"), F.col("tail.id").alias("tail_id")))


def spliced(per: DataFrame) -> DataFrame:
    before = Window.orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)
    return per.select("seg", "n", F.coalesce(F.sum("n").over(before), F.lit(0).cast("long")).alias("off"), "head_id", "tail_id")


def ranked(rows: DataFrame) -> DataFrame:
    """Rank inside the segment, from 0, in the order (vector, id)."""
    inside = Window.partitionBy("seg").orderBy("vp", "id")
    return rows.select("id", "vp", "pk", "seg", (F.row_number().over(inside) - 1).cast("long").alias("rank"))


def build(desc: DataFrame, p: list[int], r: int = 1, max_rows: int | None = None, longest: int = 4) -> Chain:
    """Multi-sort of all rows. With ``max_rows``, segments above it are cut by longer prefixes; the chain stays the same."""
    rows = keyed(desc, p, r)
    hot: tuple[DataFrame, ...] = ()
    if max_rows is not None:
        hot = tuple(hot_prefixes(rows, max_rows, longest))
        rows = deepened(rows, hot)
    nodes = ranked(rows)
    return Chain(nodes, directory(nodes), list(p), r, hot)


def on_base(desc: DataFrame, rule: str = "vc_desc", r: int = 1, max_rows: int | None = SEGMENT_ROWS) -> Chain:
    """Count, order, build: the preprocessing of a stored set, its large segments cut further."""
    return build(desc, priority.order(priority.value_cardinality(desc), rule), r, max_rows)


def materialised(chain: Chain) -> Chain:
    """The same chain with its tables kept for reuse."""
    return replace(chain, nodes=chain.nodes.persist(), directory=chain.directory.persist())


def check(links: DataFrame, order: DataFrame) -> DataFrame:
    """Counts that tell a sound list: heads, tails, broken mirrors, order violations, rows. ``order``: id, vp, pos."""
    after = links.select(F.col("id").alias("other"), F.col("prev_id").alias("back"))
    mirror = links.join(after, F.col("next_id") == F.col("other"), "left")
    broken = mirror.agg(
        F.count("*").alias("n_rows"),
        F.count_if(F.col("prev_id").isNull()).alias("heads"),
        F.count_if(F.col("next_id").isNull()).alias("tails"),
        F.count_if(F.col("next_id").isNotNull() & ~F.col("back").eqNullSafe(F.col("id"))).alias("broken"),
    )
    a = links.join(order.select("id", F.col("vp").alias("own")), "id")
    b = order.select(F.col("id").alias("next_id"), F.col("vp").alias("next_vp"))
    wrong = a.join(b, "next_id").agg(F.count_if((F.col("own") > F.col("next_vp")) | ((F.col("own") == F.col("next_vp")) & (F.col("id") > F.col("next_id")))).alias("out_of_order"))
    return broken.crossJoin(wrong)  # one row by one row


def rank_by_pointers(links: DataFrame, keep) -> DataFrame:
    """``id, pos`` by walking the predecessor pointers in doubling steps; ``keep`` cuts lineage after each (a written table).

    A test of the pointers: logarithmically many self joins, so not a way to read a large chain.
    """
    state = keep(links.select("id", F.col("prev_id").alias("at"), F.when(F.col("prev_id").isNull(), F.lit(0)).otherwise(F.lit(1)).cast("long").alias("pos")))
    while not state.where("at IS NOT NULL").isEmpty():
        ahead = state.select(F.col("id").alias("at"), F.col("at").alias("further"), F.col("pos").alias("more"))
        state = keep(state.join(ahead, "at", "left").select("id", F.col("further").alias("at"), (F.col("pos") + F.coalesce("more", F.lit(0).cast("long"))).alias("pos")))
    return state.select("id", "pos")
