"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree; DataFrame operations only.

Every source is cut into permuted blocks by hash, more of them the larger the corpus. Its target words are water-filled (weights, and a cap
at ``cap`` times its size), which gives the block draws of each source: whole passes over all its blocks and then blocks
in permuted order until the rest is met, the last one in part. The number of draws of each source is its quota. The root
of the tree holds all quotas; each node splits its urn of draws in two exact halves by a random order of the urn, so the
counts of the sources in the left half follow the multivariate hypergeometric law, down to one leaf for each output shard.
A leaf then takes the next disjoint range of each source's permuted draws, and rows are shuffled within the shard.

Words are first counted by ``FINE`` blocks of each source; blocks of about ``BLOCK_WORDS`` words are whole numbers of those, and
shards of about ``SHARD_WORDS`` words follow from the words to draw. Tables by source and block have at most ``sources x FINE`` rows,
whatever the corpus; documents meet them in one equi join in which a source is spread over all its blocks.

Defined results: a null text has 0 words, is listed, and is never drawn; a null source is a source of its own, after all others;
documents may be drawn up to ``ceil(cap)`` times, the last one of a source's draw in part; equal rows are drawn as rows of their
own; with no words at all every target is 0. Only ``doc_id``, ``source``, ``text`` are read by the plan. Columns to carry keep their
names; names that the draws have themselves (``RESERVED``) are refused with a ValueError.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, word_count, written


#: Blocks of a source at the finest; at least LEAST_BLOCKS are used.
FINE = 1 << 14
LEAST_BLOCKS = 256
BLOCK_WORDS = 500_000
SHARD_WORDS = 2_000_000
LEAST_LEVELS = 4
RESERVED = {"doc_id", "source", "size", "pass", "shard", "words", "position"}


@dataclass(frozen=True)
class Mix:
    """``documents``: doc_id, size, source_size, target, taken; ``draws``: one row for each (document, pass) drawn."""

    documents: DataFrame
    draws: DataFrame
    quotas: DataFrame  # source_no, shard, quota
    shards: int = 1 << LEAST_LEVELS


def targets(sizes: DataFrame, weights: tuple[float, ...], share: float, cap: float) -> DataFrame:
    """``source, source_no, source_size, target`` from one row ``source, source_size`` for each source."""
    numbered = sizes.withColumn("source_no", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.col("source_no") - 1, F.lit(len(weights))) + 1).cast("int"))
    all_rows = Window.partitionBy()
    filling = Window.orderBy("ratio", "source_no")
    weighed = numbered.withColumn("weight", weight).withColumn("most", F.lit(float(cap)) * F.col("source_size")).withColumn("ratio", F.col("most") / F.col("weight"))
    # with the sources of least cap by weight full, the others share what is left; the level holds once no further one is above
    before = weighed.withColumns({
        "total": F.lit(float(share)) * F.sum("source_size").over(all_rows),
        "full": F.coalesce(F.sum("most").over(filling.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)),
        "rest": F.sum("weight").over(filling.rowsBetween(0, Window.unboundedFollowing)),
    })
    level = before.withColumn("level", (F.col("total") - F.col("full")) / F.col("rest"))
    held = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "level"))).over(all_rows)["level"]
    return level.withColumn("held", held).select("source", "source_no", "source_size", F.least("most", F.coalesce(F.col("held") * F.col("weight"), F.col("most"))).alias("target"))


def _random(seed: int, *columns: Column | str) -> Column:
    return F.xxhash64(F.lit(seed), *columns)


def _same(left: Column, right: Column) -> Column:
    return left.eqNullSafe(right)


def split(quotas: DataFrame, levels: int, seed: int) -> DataFrame:
    """Quotas ``source_no, quota`` split among ``2**levels`` shards: ``source_no, shard, quota``."""
    nodes = quotas.select(F.lit(0).alias("shard"), "source_no", "quota")
    for level in range(levels):
        urn = nodes.where("quota > 0").select("shard", "source_no", F.explode(F.sequence(F.lit(1).cast("long"), "quota")).alias("ball"))
        order = Window.partitionBy("shard").orderBy(_random(seed + level, "shard", "source_no", "ball"), "source_no", "ball")
        # the odd ball goes left or right by the parity of a hash of the node
        half = F.floor((F.count("*").over(Window.partitionBy("shard")) + F.pmod(_random(seed + level, "shard"), F.lit(2))) / 2)
        side = F.when(F.row_number().over(order) <= half, F.lit(0)).otherwise(F.lit(1))
        nodes = urn.withColumn("shard", F.col("shard") * 2 + side).groupBy("shard", "source_no").agg(F.count("*").alias("quota"))
    return nodes


def power(number: float, least: int, most: int) -> int:
    """The least power of two of at least ``number`` between ``least`` and ``most``."""
    found = least
    while found < min(number, most):
        found *= 2
    return found


def plan(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), share: float = 1.5, cap: float = 2.0, blocks: int | None = None, levels: int | None = None, seed: int = 11, carry: tuple[str, ...] = ()) -> Mix:
    """Draw the mix. ``blocks``: blocks of a source; ``2**levels`` output shards (both follow the corpus unless given); ``carry``: more columns for ``draws``."""
    if RESERVED & set(carry):
        raise ValueError(f"columns of the draws cannot be carried: {sorted(RESERVED & set(carry))}")
    carried = [F.struct(*carry).alias("carried")] if carry else []
    # the mark tells apart rows of one doc_id and size
    sized = docs.select("doc_id", F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), F.xxhash64("text").alias("mark"), *carried)
    fine = blocks or FINE
    sized = sized.withColumn("block", F.pmod(_random(seed, "doc_id", "size"), F.lit(fine)).cast("int"))
    if not carry:
        sized = written(sized, "mixing-sizes")
    per_block = written(sized.groupBy("source", "block").agg(F.sum("size").alias("words")), "mixing-blocks")
    if blocks is None:
        most = per_block.groupBy("source").agg(F.sum("words").alias("w")).agg(F.max("w")).first()[0] or 0
        fewer = power(most / BLOCK_WORDS, LEAST_BLOCKS, FINE)
        sized = sized.withColumn("block", F.col("block") % fewer)
        per_block = per_block.groupBy("source", (F.col("block") % fewer).alias("block")).agg(F.sum("words").alias("words"))
    goal = targets(per_block.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, cap)
    goal = written(goal, "mixing-targets")
    named = per_block.alias("b").join(goal.alias("g"), _same(F.col("b.source"), F.col("g.source"))).select("source_no", "block", "words", "source_size", F.floor(F.col("target") + 0.5).alias("goal"))
    # passes 0, 1, ... over all blocks, each in its own permuted order; a draw takes what is left of the goal, its block's words at most
    passes = named.where("words > 0 AND goal > 0").withColumn("pass", F.explode(F.sequence(F.lit(0), F.floor((F.col("goal") - 1) / F.col("source_size")).cast("int"))))
    permuted = Window.partitionBy("source_no", "pass").orderBy(_random(seed + 1, "source_no", "pass", "block"), "block")
    ahead = F.coalesce(F.sum("words").over(permuted.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) + F.col("pass") * F.col("source_size")
    drawn = passes.withColumn("limit", F.least(F.col("words"), F.col("goal") - ahead)).where("limit > 0")
    ranked = Window.partitionBy("source_no").orderBy(_random(seed + 2, "source_no", "pass", "block"), "pass", "block")
    drawn = written(drawn.select("source_no", "pass", "block", "limit", F.row_number().over(ranked).cast("long").alias("ball")), "mixing-draws")
    if levels is None:
        found = drawn.agg(F.sum("limit").alias("words"), F.count("*").alias("balls")).first()
        levels = power((found["words"] or 0) / SHARD_WORDS, 1 << LEAST_LEVELS, max(1 << LEAST_LEVELS, found["balls"] // 4)).bit_length() - 1
    quotas = written(split(drawn.groupBy("source_no").agg(F.count("*").alias("quota")), levels, seed + 3), "mixing-quotas")
    dealt = quotas.withColumn("upto", F.sum("quota").over(Window.partitionBy("source_no").orderBy("shard")))
    dealt = dealt.select("source_no", "shard", F.explode(F.sequence(F.col("upto") - F.col("quota") + 1, F.col("upto"))).alias("ball"))
    pieces = drawn.join(dealt, ["source_no", "ball"]).groupBy("source_no", "block").agg(F.collect_list(F.struct("pass", "shard", "limit")).alias("pieces"))
    by_block = goal.join(per_block.select(F.col("source").alias("s"), "block"), _same(F.col("source"), F.col("s"))).drop("s")
    by_block = written(by_block.join(pieces, ["source_no", "block"], "left"), "mixing-plan")
    ahead_here = F.sum("size").over(Window.partitionBy("source", "block").orderBy(_random(seed + 4, "doc_id", "size"), "doc_id", "size", "mark").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    met = sized.alias("d").join(by_block.alias("p"), _same(F.col("d.source"), F.col("p.source")) & (F.col("d.block") == F.col("p.block"))).select("d.*", "source_no", "source_size", "target", "pieces")
    took = F.transform(F.coalesce("pieces", F.array()), lambda p: F.struct(p["pass"].alias("pass"), p["shard"].alias("shard"), F.greatest(F.lit(0).cast("long"), F.least(F.col("size"), p["limit"] - F.col("ahead"))).alias("words")))
    rows = met.withColumn("ahead", ahead_here).withColumn("took", F.filter(took, lambda t: t["words"] > 0))
    taken = F.aggregate("took", F.lit(0).cast("long"), lambda total, t: total + t["words"])
    documents = rows.select("doc_id", "size", "source_size", "target", taken.alias("taken"), F.size("took").cast("int").alias("n_draws"))
    kept = ["carried"] if carry else []
    draws = rows.select("doc_id", "source", *kept, "size", F.explode("took").alias("t"))
    draws = draws.select("doc_id", "source", *[f"carried.{c}" for c in carry], "size", "t.pass", "t.shard", "t.words")
    draws = draws.withColumn("position", _random(seed + 5, "shard", "doc_id", "pass"))
    return Mix(documents, draws, quotas, 1 << levels)


def shuffled(mix: Mix) -> DataFrame:
    """The drawn rows, each shard together and in random order inside it; a text drawn in part is cut after that many words."""
    draws = mix.draws
    if "text" in draws.columns:
        cut = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(WORD), F.lit(0)), F.lit(1), F.col("words").cast("int")), " ")
        draws = draws.withColumn("text", F.when(F.col("words") < F.col("size"), cut).otherwise(F.col("text")))
    return draws.repartition(mix.shards, "shard").sortWithinPartitions("shard", "position")
