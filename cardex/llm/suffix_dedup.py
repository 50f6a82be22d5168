"""Exact substring removal over bytes by suffix arrays built through linear grouping.

Candidates first (``winnow``): stretches of the corpus whose 400-byte windows share their 50-byte, then 200-byte and then
300-byte anchors with others; equal stretches become one. Windows of a stretch with one anchor form a context, and all contexts
of an anchor meet in one group: two equal windows always do. Equal contexts become one; a context with two or more places
is repeated as a whole. For each group with a context left open, the suffix array of its distinct contexts is built
(``suffix_groups``), and a window is repeated when a neighbour in that array starts with the same bytes.

A group whose distinct contexts exceed ``group_bytes`` is not gathered: its windows are counted one by one under a
128-bit hash, which needs no group in memory and finds the same windows.

Defined results: a null text is empty; texts shorter than the window lose nothing; equal rows, even with one ``doc_id``,
are different places. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_long, slices, written
from .suffix_groups import suffix_array
from .winnow import anchored, bodies, by_bytes, counted_windows, covered, distinct, refine, runs, spans_by_document
#: Contexts handed to one call of the solver, about.
SHARD_BYTES = 2 << 20


def repeated_starts(contexts: list[bytes], window: int) -> list[list[int]]:
    """For each context, the starts of its windows that also start elsewhere among the contexts."""
    joined, home = bytearray(), []
    for body in contexts:
        home.append(len(joined))
        joined += body + b"\0"
    ends = [h + len(b) for h, b in zip(home, contexts)]
    owner = np.repeat(np.arange(len(contexts)), [len(b) + 1 for b in contexts])
    text, at = bytes(joined), np.arange(len(joined))
    fits = np.asarray(ends)[owner] - at >= window
    symbols = np.frombuffer(text, dtype=np.uint8).astype(np.int64) + 1
    symbols[ends] = 0  # an end of a context is below every byte
    order = np.asarray(suffix_array(symbols.tolist()))
    order = order[fits[order]]  # equal windows stay neighbours
    found: list[list[int]] = [[] for _ in contexts]
    last, last_is_in = -1, False
    for i in order.tolist():
        same = last >= 0 and text[last : last + window] == text[i : i + window]
        if same and not last_is_in:
            found[owner[last]].append(last - home[owner[last]])
        if same:
            found[owner[i]].append(i - home[owner[i]])
        last, last_is_in = i, same
    return [sorted(x) for x in found]


def _contexts(once: DataFrame, window: int, k: int) -> DataFrame:
    """(v, d1, d2, at, body, places): runs of windows with one anchor hash, as bytes."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "body", 1 << 20):
                s = by_bytes(batch.column("body"))
                a = anchored(s, window, k)
                if not len(a.start):
                    continue
                first = np.flatnonzero(np.concatenate([[True], (a.row[1:] != a.row[:-1]) | (a.least[1:] != a.least[:-1])]))
                last = np.append(first[1:], len(a.start)) - 1
                row = a.row[first]
                of = pa.array(row)
                yield pa.RecordBatch.from_arrays(
                    [as_long(a.least[first]), batch.column("d1").take(of), batch.column("d2").take(of), pa.array((a.start[first] - s.offset[row]).astype(np.int32)), s.cut(a.start[first], a.start[last] + window), batch.column("places").take(of)],
                    names=["v", "d1", "d2", "at", "body", "places"],
                )

    cut = once.mapInArrow(kernel, "v long, d1 long, d2 long, at int, body binary, places long")
    return cut.withColumns({"c1": F.xxhash64("body"), "c2": F.xxhash64(F.lit(1), "body", F.lit(2)), "bytes": F.length("body")})


def repeated(stretches: DataFrame, window: int, k: int, group_bytes: int, label: str = "suffix") -> DataFrame:
    """(doc_id, key, spans) of the bytes covered by windows that occur at least twice among ``stretches``."""
    tagged, once = distinct(stretches, label)
    contexts = written(_contexts(once, window, k), f"{label}-contexts")
    kinds = written(contexts.groupBy("v", "c1", "c2").agg(F.sum("places").alias("n"), F.min(F.struct("d1", "d2", "at")).alias("one"), F.first("bytes").alias("bytes")), f"{label}-kinds")
    open_ = F.sum((F.col("n") == 1).cast("long"))
    groups = written(kinds.groupBy("v").agg(open_.alias("open"), F.sum("bytes").alias("total")).where("open > 0").select("v", "total"), f"{label}-groups")
    small = groups.where(F.col("total") <= group_bytes)
    # groups are dealt out in shards of about SHARD_BYTES, each one call of the solver
    shards = max(1, -(-(small.agg(F.sum("total")).first()[0] or 0) // SHARD_BYTES))
    gathered = kinds.join(small.select("v"), "v").select("v", "c1", "c2", "n", "one.*")
    inputs = contexts.select("d1", "d2", "at", "body").join(gathered, ["d1", "d2", "at"]).select("v", "c1", "c2", "n", "body")

    def solve(table: pa.Table) -> pa.Table:
        table = table.sort_by("v")
        body, places, v = table.column("body").to_pylist(), table.column("n").to_pylist(), np.asarray(table.column("v"))
        bound = np.flatnonzero(np.diff(v, prepend=v[:1] + 1, append=v[-1:] + 1))
        rows: list[tuple[int, int, int]] = []
        for first, end in zip(bound.tolist(), bound[1:].tolist()):
            for i, starts in enumerate(repeated_starts(body[first:end], window), first):
                if places[i] == 1 and starts:
                    at = np.asarray(starts)
                    lo, hi = runs(at, np.zeros_like(at))
                    rows += [(i, int(x), int(y) + window) for x, y in zip(at[lo], at[hi])]
        of = pa.array([r[0] for r in rows], pa.int64())
        return pa.table({**{c: table.column(c).take(of) for c in ("c1", "c2", "v")}, "lo": pa.array([r[1] for r in rows], pa.int64()), "hi": pa.array([r[2] for r in rows], pa.int64())})

    solved = inputs.groupBy(F.pmod(F.xxhash64("v"), F.lit(shards)).alias("shard")).applyInArrow(solve, "c1 long, c2 long, v long, lo long, hi long")
    whole = kinds.where("n > 1").select("c1", "c2", "v", F.lit(0).cast("long").alias("lo"), F.col("bytes").cast("long").alias("hi"))
    answers = written(solved.unionByName(whole), f"{label}-answers")
    single = contexts.where("places = 1").select("v", "c1", "c2", "d1", "d2", "at").join(answers, ["v", "c1", "c2"]).select("d1", "d2", (F.col("at") + F.col("lo")).alias("lo"), (F.col("at") + F.col("hi")).alias("hi"))
    vast = groups.where(F.col("total") > group_bytes).select("v")
    counted = counted_windows(contexts.join(vast, "v").select("d1", "d2", "at", "places", "body"), "bytes", window, f"{label}-vast")
    entire = once.where("places > 1").select("d1", "d2", F.lit(0).cast("long").alias("lo"), F.lit(None).cast("long").alias("hi"))
    found = written(single.unionByName(counted).unionByName(entire), f"{label}-spans")
    return spans_by_document(tagged.withColumn("n", F.length("body").cast("long")), found)


def remove(docs: DataFrame, window: int = 400, group_bytes: int = 1 << 19, bytes_out: bool = False) -> DataFrame:
    """Per document: ``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` and, if asked for, ``kept`` (binary)."""
    table = stretches = bodies(docs)
    for k in (window // 8, window // 2, 3 * window // 4):
        stretches = refine(stretches, "bytes", window, k, f"suffix{k}")
    spans = written(repeated(stretches, window, window // 2, group_bytes), "suffix-found")
    joined = table.join(spans.withColumnRenamed("doc_id", "of"), (F.col("of").eqNullSafe(F.col("doc_id"))) & (spans["key"] == table["key"]), "left").select("doc_id", "body", "spans")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for batch in slices(big, "body", 1 << 20):
                s = by_bytes(batch.column("body"))
                gone = covered(batch, s.offset, len(s.hash))
                row = s.row()
                removed = np.bincount(row[gone], minlength=batch.num_rows)
                at = np.flatnonzero(gone)
                lo, _ = runs(at, row[at])
                spans_n = np.bincount(row[at][lo], minlength=batch.num_rows)
                left = np.frombuffer(s.raw, dtype=np.uint8)[~gone].tobytes()
                ends = np.concatenate([[0], np.cumsum(np.diff(s.offset) - removed)]).tolist()
                kept = [left[a:b] for a, b in zip(ends, ends[1:])]
                columns = [batch.column("doc_id"), *(pa.array(x, pa.int64()) for x in (np.diff(s.offset), removed, spans_n)), pa.array([hashlib.sha256(x).hexdigest() for x in kept])]
                yield pa.RecordBatch.from_arrays([*columns, *([pa.array(kept, pa.binary())] if bytes_out else [])], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if bytes_out else [])])

    return joined.mapInArrow(kernel, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if bytes_out else ""))
