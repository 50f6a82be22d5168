"""Storm ingest: key a step, group it, order each group with its stored segment, splice the sublists.

Only segments that share a key with the step are read and ordered again; the splice touches one row for each segment.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .chain import Chain, directory, keyed, ranked, spliced


def key_step(step: DataFrame, p: list[int], r: int = 1) -> DataFrame:
    """First phase: rearranged vector and key of each arriving row; no shuffle."""
    return keyed(step, p, r)


def group_step(rows: DataFrame, form: str = "rows") -> DataFrame:
    """Second phase: rows of one key together.

    ``rows`` uses the exchange itself as the grouping; ``arrays`` and ``two_level`` build one array for each key (for small
    groups: an array must fit into a row), the latter after a first grouping inside each input partition.
    """
    if form == "rows":
        return rows.repartition("seg")
    item = F.struct("vp", "id")
    if form == "arrays":
        return rows.groupBy("seg").agg(F.array_sort(F.collect_list(item)).alias("items"))
    if form == "two_level":
        local = rows.withColumn("part", F.spark_partition_id()).groupBy("part", "seg").agg(F.collect_list(item).alias("some"))
        return local.groupBy("seg").agg(F.array_sort(F.flatten(F.collect_list("some"))).alias("items"))
    raise ValueError(f"no form {form}")


def fetch(nodes: DataFrame, rows: DataFrame) -> DataFrame:
    """Stored rows of the segments a step touches."""
    touched = rows.select("seg").distinct()
    return nodes.join(touched, "seg", "left_semi")


def _cogrouped(stored: DataFrame, rows: DataFrame, place: Callable[[list, list], list]) -> DataFrame:
    """Both sides by segment; ``place`` merges two lists of (vector, id)."""

    def merge(left: pa.Table, right: pa.Table) -> pa.Table:
        some = left if left.num_rows else right
        both = [[(tuple(v), i) for v, i in zip(t.column("vp").to_pylist(), t.column("id").to_pylist())] for t in (left, right)]
        done = place(sorted(both[0]), both[1])
        n = len(done)
        return pa.table({
            "id": pa.array([i for _, i in done], pa.int64()),
            "vp": pa.array([list(v) for v, _ in done], pa.list_(pa.int32())),
            "pk": pa.array([done[0][0][0]] * n, pa.int32()),
            "seg": pa.array([some.column("seg")[0].as_py()] * n, pa.list_(pa.int32())),
            "rank": pa.array(np.arange(n), pa.int64()),
        })

    fresh = lambda t: t.select(*[F.col(c).alias(c) for c in ("id", "vp", "seg")])  # noqa: E731  # new column ids: both may stem from one table
    pair = fresh(stored).groupBy("seg").cogroup(fresh(rows).groupBy("seg"))
    return pair.applyInArrow(merge, "id long, vp array<int>, pk int, seg array<int>, rank long")


def _linear(stored: list, arrived: list) -> list:
    """Merge of two sorted runs."""
    out, i = [], 0
    for x in sorted(arrived):
        while i < len(stored) and stored[i] < x:
            out.append(stored[i])
            i += 1
        out.append(x)
    return out + stored[i:]


def _bisected(stored: list, arrived: list) -> list:
    """Each arriving row placed by binary search among the stored ones."""
    at: dict[int, list] = {}
    for x in arrived:
        at.setdefault(bisect_right(stored, x), []).append(x)
    out = []
    for i in range(len(stored) + 1):
        out += sorted(at.get(i, ()))
        out += stored[i : i + 1]
    return out


def merge_segments(rows: DataFrame, stored: DataFrame, how: str = "window") -> DataFrame:
    """Third phase: the sublists, as nodes with ranks, of the touched segments."""
    if how == "window":
        columns = ["id", "vp", "pk", "seg"]
        return ranked(stored.select(*columns).unionByName(rows.select(*columns)))
    if how == "cogroup":
        return _cogrouped(stored, rows, _linear)
    if how == "bisect":
        return _cogrouped(stored, rows, _bisected)
    raise ValueError(f"no way to merge {how}")


def splice(chain: Chain, sublists: DataFrame, how: str = "directory") -> Chain:
    """Fourth phase: sublists into the chain.

    ``directory`` replaces the touched segments' directory rows and runs the offsets anew; ``single`` sends all rows through one
    task, as a single reducer would (small data only, kept for reference).
    """
    untouched = chain.nodes.join(sublists.select("seg").distinct(), "seg", "left_anti")
    nodes = untouched.select(*sublists.columns).unionByName(sublists)
    if how == "directory":
        return replace(chain, nodes=nodes, directory=spliced_directory(chain.directory, sublists))
    if how == "single":
        whole = nodes.coalesce(1).withColumn("pos", (F.row_number().over(Window.orderBy("vp", "id")) - 1).cast("long"))
        first = whole.groupBy("seg").agg(F.min("pos").alias("off"))
        one = whole.join(first, "seg").select("id", "vp", "pk", "seg", (F.col("pos") - F.col("off")).alias("rank"))
        return replace(chain, nodes=one, directory=directory(one))
    raise ValueError(f"no way to splice {how}")


def spliced_directory(before: DataFrame, sublists: DataFrame) -> DataFrame:
    """The directory with the rows of the touched segments replaced; one row a segment is all it reads."""
    at = F.struct("vp", "id")
    per = sublists.groupBy("seg").agg(F.count("*").alias("n"), F.min(at).alias("head"), F.max(at).alias("tail"))
    fresh = per.select("seg", "n", F.col("head.id").alias("head_id"), F.col("tail.id").alias("tail_id"))
    kept = before.select("seg", "n", "head_id", "tail_id").join(fresh.select("seg"), "seg", "left_anti")
    return spliced(kept.unionByName(fresh))


def unseen(chain: Chain, rows: DataFrame) -> DataFrame:
    """Rows of a step whose key has no stored segment."""
    return rows.join(chain.directory.select("seg"), "seg", "left_anti")


def once(rows: DataFrame) -> DataFrame:
    """One row of each id: of several vectors under one id the least counts."""
    return rows.groupBy("id").agg(F.min(F.struct("vp", "pk", "seg")).alias("x")).select("id", "x.vp", "x.pk", "x.seg")


def arriving(rows: DataFrame, stored: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    """Keyed rows of a step that are new.

    A row sent again has its vector's segment, so only the touched segments (``stored``) need to be looked at. Whether an id
    is stored under another vector, in a segment that the step may not touch, is asked of ``ids`` where that is given.
    """
    return once(rows).join((stored if ids is None else ids).select("id"), "id", "left_anti")


def ingest_step(chain: Chain, step: DataFrame, how: str = "window", splice_how: str = "directory", ids: DataFrame | None = None) -> Chain:
    """One step, end to end. Rows that are stored already (same id and vector) are re-sent ones and change nothing."""
    rows = chain.keyed(step)
    stored = fetch(chain.nodes, rows)
    return splice(chain, merge_segments(arriving(rows, stored, ids), stored, how), splice_how)


@dataclass(frozen=True)
class Layers:
    """A chain during a storm: the stored nodes, never rewritten, and the sublists of each step over them.

    ``top`` holds the current rows of every segment that any step has touched, ``touched`` the step each of them comes from.
    """

    chain: Chain
    tops: tuple[DataFrame, ...] = ()  # id, vp, pk, seg, rank: sublists by step
    directory: DataFrame | None = None

    def fetch(self, segs: DataFrame) -> DataFrame:
        """Rows of the segments ``segs (seg)``: of each the latest layer that has it."""
        out, left = [], segs.select("seg").distinct()
        for layer in reversed(self.tops):
            out.append(layer.join(left, "seg", "left_semi"))
            left = left.join(layer.where("rank = 0").select("seg"), "seg", "left_anti")
        out.append(self.chain.nodes.join(left, "seg", "left_semi").select("id", "vp", "pk", "seg", "rank"))
        return union_of(*out)

    def step(self, rows: DataFrame, keep: Callable[[DataFrame], DataFrame], how: str = "window") -> Layers:
        """One more step (descriptors ``id, v``): writes the sublists of the segments it touches, and nothing else of the nodes."""
        arrived = self.chain.keyed(rows)
        stored = self.fetch(arrived)
        sublists = keep(merge_segments(arriving(arrived, stored), stored, how).select("id", "vp", "pk", "seg", "rank"))
        return Layers(self.chain, (*self.tops, sublists), keep(spliced_directory(self.directory or self.chain.directory, sublists)))

    def folded(self) -> Chain:
        """The chain with all layers in place."""
        nodes, over = [], None
        for layer in reversed(self.tops):
            nodes.append(layer if over is None else layer.join(over, "seg", "left_anti"))
            segs = layer.where("rank = 0").select("seg")
            over = segs if over is None else over.unionByName(segs)
        base = self.chain.nodes.select("id", "vp", "pk", "seg", "rank")
        nodes.append(base if over is None else base.join(over, "seg", "left_anti"))
        return replace(self.chain, nodes=union_of(*nodes), directory=self.directory or self.chain.directory)


def ingest_storm(chain: Chain, steps: DataFrame, keep: Callable[[DataFrame], DataFrame], how: str = "window", fold_every: int = 16) -> Chain:
    """All steps in order; ``keep`` cuts lineage (a checkpoint or a written table).

    A step writes its own segments over the stored ones; after ``fold_every`` of them the layers are folded into one, so the
    rewriting of untouched rows is shared by that many steps.
    """
    numbers = [r["step"] for r in steps.select("step").distinct().orderBy("step").collect()]  # as many as steps
    layers = Layers(chain)
    for number in numbers:
        layers = layers.step(steps.where(F.col("step") == number).select("id", "v"), keep, how)
        if len(layers.tops) >= fold_every:
            done = layers.folded()
            layers = Layers(replace(done, nodes=keep(done.nodes)))
    return layers.folded()


def delta(before: DataFrame, after: DataFrame) -> DataFrame:
    """``id, op``: nodes that are new, and stored nodes with a changed pointer. Inputs are links."""
    b = before.select("id", F.col("prev_id").alias("bp"), F.col("next_id").alias("bn"))
    met = after.join(b.withColumn("was", F.lit(True)), "id", "left")
    op = F.when(F.col("was").isNull(), "new").when(~F.col("prev_id").eqNullSafe(F.col("bp")) | ~F.col("next_id").eqNullSafe(F.col("bn")), "moved")
    return met.select("id", op.alias("op")).where("op IS NOT NULL")


def union_of(*parts: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
