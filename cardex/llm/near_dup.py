"""Near duplicates by SuperMinHash, banding, exact verification and connected components.

A text's set is its distinct word shingles (words with A-Z lower-cased; a text of fewer words is one shingle). In a SuperMinHash
signature every element of the set visits the registers in its own random permutation and offers rank + uniform number to each in
turn, so the offers of one element are correlated and the signature varies less than that of plain MinHash; a set is finished as soon
as every register is below the rank to come, mostly after very few ranks.

Texts with equal sets form one class, told by a 128-bit digest, and only classes go on. Classes that share a band are
gathered into coarse clusters (links to the least class of each bucket, then components): every pair of classes that share any band
is in one cluster. Inside a cluster all pairs are compared on full sets by posting lists; a cluster too large for one task is cut into
blocks, one task for each pair of blocks. A task returns a forest of its links, never the pairs. Bands are as many as keep the chance
of missing a pair at the threshold under ``miss`` (1e-8).

Defined results: null, empty and blank texts have an empty set, n_shingles 0, and stand alone; equal rows (even with one doc_id) are in one
component; a null doc_id takes part and never names a component unless all of its members are null. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import MASK, Rolling, Words, as_long, forget, free_name, hashes, mixed, slices, written
from .components import components

ROWS = 5
#: Shingles of one task's block of a cluster.
BLOCK_SHINGLES = 1_000_000


def bands_for(similarity: float, miss: float = 1e-8, rows: int = ROWS) -> int:
    return math.ceil(math.log(miss) / math.log(1 - similarity**rows))


def shingle_sets(text: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of every row, one after another, and the bounds of the rows."""
    words = Words(pc.ascii_lower(pc.fill_null(text, "").cast(pa.string())))
    if not len(words.code):
        return np.zeros(0, dtype=np.uint64), np.zeros(words.rows + 1, dtype=np.int64)
    left = words.left()
    roll = Rolling(hashes(words.entries)[words.code])
    full = np.flatnonzero(left >= width)
    brief = np.flatnonzero((words.count > 0) & (words.count < width))
    start = np.concatenate([full, words.offset[brief]])
    value = np.concatenate([roll.window(full, width), roll.window(words.offset[brief], words.count[brief])])
    order = np.argsort(start, kind="stable")
    start, value = start[order], value[order]
    bound = np.searchsorted(start, words.offset)
    sets = [np.unique(value[lo:hi]) for lo, hi in zip(bound, bound[1:])]
    return np.concatenate(sets), np.concatenate([[0], np.cumsum([len(x) for x in sets])])


def superminhash(element: np.ndarray, offset: np.ndarray, registers: int) -> np.ndarray:
    """One signature of ``registers`` numbers for every set (rows of ``offset``); an empty set keeps infinities."""
    rows = len(offset) - 1
    h = np.full((rows, registers), np.inf)
    flat = h.reshape(-1)
    row = np.repeat(np.arange(rows), np.diff(offset))
    permutation: np.ndarray | None = None
    for rank in range(registers):
        if not len(element):
            break
        state = mixed(element + np.uint64((rank + 1) * 0x9E3779B97F4A7C15 & MASK))
        uniform = (state >> np.uint64(11)).astype(np.float64) * 2.0**-53
        swap = rank + ((mixed(state) >> np.uint64(32)) * np.uint64(registers - rank) >> np.uint64(32)).astype(np.int64)
        if permutation is None:
            slot = swap
        else:
            each = np.arange(len(element))
            slot = permutation[each, swap].astype(np.int64)
            permutation[each, swap] = permutation[:, rank]
        np.minimum.at(flat, row * registers + slot, uniform + rank)
        going = (h.max(axis=1) >= rank + 1)[row]  # what is to come is rank + 1 at least
        if permutation is None:
            element, row, first = element[going], row[going], swap[going]
            permutation = np.tile(np.arange(registers, dtype=np.int16), (len(element), 1))
            permutation[np.arange(len(element)), first] = 0
        elif not going.all():
            element, row, permutation = element[going], row[going], permutation[going]
    return h


def _bands(signature: np.ndarray, bands: int) -> np.ndarray:
    bits = signature[:, : bands * ROWS].copy().view(np.uint64).reshape(len(signature), bands, ROWS)
    value = np.tile(mixed(np.arange(1, bands + 1, dtype=np.uint64)), (len(signature), 1))
    for i in range(ROWS):
        value = mixed(value * np.uint64(3) + bits[:, :, i])
    return value


def signatures(docs: DataFrame, width: int, bands: int) -> DataFrame:
    """``doc_id, key, n, d1, d2, bands`` of every document; ``bands`` is null for an empty set."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                element, offset = shingle_sets(batch.column("text"), width)
                digest = [xxhash.xxh3_128_intdigest(element[lo:hi].tobytes()) for lo, hi in zip(offset, offset[1:])]
                d1, d2 = (as_long(np.array([d >> s & MASK for d in digest], dtype=np.uint64)) for s in (0, 64))
                n = np.diff(offset)
                value = _bands(superminhash(element, offset, bands * ROWS), bands)
                listed = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * bands, pa.int32()), as_long(value.reshape(-1)))
                listed = pc.if_else(pa.array(n > 0), listed, pa.nulls(len(n), listed.type))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("key"), pa.array(n, pa.int64()), d1, d2, listed], names=["doc_id", "key", "n", "d1", "d2", "bands"])

    return docs.mapInArrow(kernel, "doc_id long, key long, n long, d1 long, d2 long, bands array<long>")


def _sets(docs: DataFrame, width: int) -> DataFrame:
    """``cluster, d1, d2, n, elements`` (packed) of the documents given, which carry ``cluster, d1, d2``."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                element, offset = shingle_sets(batch.column("text"), width)
                packed = pa.array([element[lo:hi].tobytes() for lo, hi in zip(offset, offset[1:])], pa.binary())
                yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in ("cluster", "d1", "d2")), pa.array(np.diff(offset), pa.int64()), packed], names=["cluster", "d1", "d2", "n", "elements"])

    return docs.select("cluster", "d1", "d2", "text").mapInArrow(kernel, "cluster long, d1 long, d2 long, n long, elements binary")


def forest(sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """A spanning forest of the links ``100 * |a and b| >= percent * |a or b|`` among the sets."""
    size = np.array([len(x) for x in sets])
    order = np.argsort(size, kind="stable")
    everything = np.concatenate([sets[i] for i in order])
    owner = np.repeat(np.arange(len(sets)), size[order])
    _, code = np.unique(everything, return_inverse=True)
    posted = np.argsort(code, kind="stable")
    bound = np.concatenate([[0], np.cumsum(np.bincount(code))])
    ends = np.concatenate([[0], np.cumsum(size[order])])
    root = list(range(len(sets)))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    links = []
    sized = size[order]
    for x in range(1, len(sets)):
        own = code[ends[x] : ends[x + 1]]
        lo, width = bound[own], bound[own + 1] - bound[own]
        at = np.arange(width.sum()) - np.repeat(np.cumsum(width) - width - lo, width)
        shared = np.bincount(owner[posted[at]], minlength=len(sets))[:x]
        for y in np.flatnonzero(100 * shared >= percent * (sized[x] + sized[:x] - shared)).tolist():
            a, b = find(x), find(y)
            if a != b:
                root[a] = b
                links.append((int(order[x]), int(order[y])))
    return links


def _links(sets: DataFrame, percent: int, block: int) -> DataFrame:
    """``a, b`` (structs of d1, d2): links enough to join every component of each cluster."""
    load = sets.groupBy("cluster").agg(F.sum("n").alias("load")).select("cluster", F.ceil(F.col("load") / F.lit(block)).cast("int").alias("cuts"))
    placed = sets.join(load, "cluster").withColumn("own", F.pmod(F.xxhash64("d1", "d2"), F.col("cuts")).cast("int"))
    other = F.when(F.col("cuts") < 2, F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), F.col("cuts") - 1), lambda x: x != F.col("own")))
    paired = placed.withColumn("other", F.explode(other)).select("cluster", "d1", "d2", "elements", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"))

    def solve(table: pa.Table) -> pa.Table:
        found = forest([np.frombuffer(x, dtype=np.uint64) for x in table.column("elements").to_pylist()], percent)
        a, b = (pa.array([f[i] for f in found], pa.int64()) for i in (0, 1))
        return pa.table({"a1": table.column("d1").take(a), "a2": table.column("d2").take(a), "b1": table.column("d1").take(b), "b2": table.column("d2").take(b)})

    found = paired.groupBy("cluster", "lo", "hi").applyInArrow(solve, "a1 long, a2 long, b1 long, b2 long")
    return found.select(F.struct(F.col("a1").alias("d1"), F.col("a2").alias("d2")).alias("a"), F.struct(F.col("b1").alias("d1"), F.col("b2").alias("d2")).alias("b"))


def find(docs: DataFrame, width: int = 5, percent: int = 80, block: int = BLOCK_SHINGLES) -> DataFrame:
    """``doc_id, key, n_shingles, component_id, kept`` of every document."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("key"), "text")
    signed = written(signatures(docs, width, bands_for(percent / 100)), "near-signatures")
    one, rank = F.struct("doc_id", "key"), F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")
    classes = written(signed.where("n > 0").groupBy("d1", "d2").agg(F.min("doc_id").alias("least"), F.min(one).alias("one"), F.min(rank).alias("own"), F.first("bands").alias("bands")), "near-classes")
    rows = classes.select("d1", F.explode("bands").alias("h"))
    heads = written(rows.groupBy("h").agg(F.count("*").alias("n"), F.min("d1").alias("head")).where("n > 1").select("h", "head"), "near-buckets")
    coarse = rows.join(heads, "h").where("d1 <> head").select(F.col("d1").alias("a"), F.col("head").alias("b"))
    clusters = written(components(coarse, "near-clusters").select(F.col("node").alias("d1"), F.col("component").alias("cluster")), "near-clusters")
    chosen = written(classes.join(clusters, "d1").select("cluster", "d1", "d2", F.col("one.doc_id").alias("of"), F.col("one.key").alias("key")), "near-chosen")
    # equal rows share doc_id and key and have equal sets: one of them is enough, and two do no harm
    # a merge join at every size: what is shuffled then grows with the documents, not by a jump
    wanted = docs.join(chosen.hint("merge"), (docs["key"] == chosen["key"]) & docs["doc_id"].eqNullSafe(chosen["of"])).select("cluster", "d1", "d2", "text")
    sets = written(_sets(wanted, width), "near-sets")
    forget(chosen, heads)
    linked = written(components(_links(sets, percent, block), "near-links").select("node.d1", "node.d2", "component"), "near-components")
    forget(sets)
    named = linked.join(classes.select("d1", "d2", "least", "own"), ["d1", "d2"])
    least = named.groupBy("component").agg(F.min("least").alias("component_id"), F.min("own").alias("best"))
    answers = written(classes.join(linked, ["d1", "d2"], "left").join(least, "component", "left").select("d1", "d2", F.coalesce("component_id", "least").alias("component_id"), F.coalesce("best", "own").alias("best")), "near-answers")
    met = signed.drop("bands").join(answers, ["d1", "d2"], "left").withColumn("component_id", F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")))
    # one row of each component: its least (doc_id, key) with a doc_id before none, and of rows that repeat in full the first
    turn = F.row_number().over(Window.partitionBy("doc_id", "key").orderBy(F.lit(1)))
    kept = F.col("n").eqNullSafe(0) | (one.eqNullSafe(F.struct("best.doc_id", "best.key")) & (F.col("turn") == 1))
    return met.withColumn("turn", turn).select("doc_id", "key", F.col("n").alias("n_shingles"), "component_id", kept.alias("kept"))


def keep_one(docs: DataFrame, **options: int) -> DataFrame:
    """The rows of ``docs`` that stand for their component, all columns."""
    key, d, k = (free_name(docs, x) for x in ("_key", "_d", "_k"))
    found = find(docs, **options).groupBy(F.col("doc_id").alias(d), F.col("key").alias(k))
    stay = found.agg(F.sum(F.col("kept").cast("int")).alias("stays"), F.count("*").alias("times")).where("stays > 0")
    stay = written(stay.select(d, k, (F.col("stays") < F.col("times")).alias("many")), "near-kept")
    keyed = docs.withColumn(key, F.xxhash64(F.col("doc_id").cast("long"), "text"))
    rows = lambda s: keyed.join(s.select(d, k), (F.col(key) == F.col(k)) & F.col("doc_id").eqNullSafe(F.col(d)), "left_semi")
    # only rows that repeat in full are gathered to pick one
    return rows(stay.where("NOT many")).unionByName(rows(stay.where("many")).dropDuplicates(["doc_id", key])).drop(key)
