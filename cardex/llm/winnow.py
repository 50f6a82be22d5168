"""Candidate windows by sampled anchors, without loss: the filter under exact substring removal.

Two equal windows of W symbols hold the same k-symbol strings, hence the same least hash among them, at the same
place. So each window is stood for by its least k-symbol string (its anchor), which neighbouring windows share, and
only anchors travel: about 2 / (W - k) of the positions. A window whose anchor occurs once in the corpus is unique.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, Words, as_long, hashes, hashes2, mixed, sliding, slices, written


@dataclass
class Symbols:
    """The symbols of a batch of bodies in a row, as hashes; ``offset`` bounds each body."""

    hash: np.ndarray
    offset: np.ndarray
    words: Words | None = None
    raw: bytes | None = None

    def second(self) -> np.ndarray:
        """An independent hash of every symbol."""
        if self.words is None:
            return SECOND_BYTE_HASH[np.frombuffer(self.raw, dtype=np.uint8)]
        return hashes2(self.words.entries)[1][self.words.code] if len(self.hash) else self.hash

    def row(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.offset) - 1), np.diff(self.offset))

    def left(self) -> np.ndarray:
        return np.repeat(self.offset[1:], np.diff(self.offset)) - np.arange(len(self.hash))

    def cut(self, lo: np.ndarray, hi: np.ndarray) -> pa.Array:
        """The bodies of the given ranges of symbols."""
        if self.words is None:
            return pa.array([self.raw[a:b] for a, b in zip(lo.tolist(), hi.tolist())], pa.binary())
        width = hi - lo
        ends = np.concatenate([[0], np.cumsum(width)])
        at = np.arange(ends[-1]) - np.repeat(ends[:-1] - lo, width)
        taken = self.words.entries.cast(pa.binary()).take(pa.array(self.words.code[at]))
        return pc.binary_join(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), taken), b" ")


BYTE_HASH = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))

SECOND_BYTE_HASH = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))


def by_words(body: pa.Array) -> Symbols:
    words = Words(body.cast(pa.string()))
    h = hashes(words.entries)
    return Symbols(h[words.code] if len(words.code) else np.zeros(0, dtype=np.uint64), words.offset, words=words)


def by_bytes(body: pa.Array) -> Symbols:
    body = pc.fill_null(body.cast(pa.binary()), b"")
    ends = np.frombuffer(body.buffers()[1], dtype=np.int32)[body.offset : body.offset + len(body) + 1].astype(np.int64)
    data = body.buffers()[2]
    raw = memoryview(data)[ends[0] : ends[-1]].tobytes() if data is not None else b""
    return Symbols(BYTE_HASH[np.frombuffer(raw, dtype=np.uint8)], ends - ends[0], raw=raw)


UNITS = {"words": by_words, "bytes": by_bytes}


@dataclass
class Anchored:
    """Windows that fit into their body: their starts and rows, and the hash of the anchor of each."""

    start: np.ndarray
    row: np.ndarray
    least: np.ndarray
    gram: np.ndarray  # hash of the k symbols from each position on


def anchored(s: Symbols, window: int, k: int) -> Anchored:
    n = len(s.hash)
    if n < window:
        none = np.zeros(0, dtype=np.int64)
        return Anchored(none, none, np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.uint64))
    gram = Rolling(s.hash).window(np.arange(n - k + 1), k)
    least = sliding(gram, window - k + 1)
    start = np.flatnonzero(s.left()[: n - window + 1] >= window)
    return Anchored(start, s.row()[start], least[start], gram)


def anchor_counts(s: Symbols, window: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, anchor hash, places in the row) of every distinct anchor of every row."""
    a = anchored(s, window, k)
    if not len(a.start):
        return a.row, a.least, a.row
    reach = np.zeros(len(a.gram) + window - k, dtype=np.uint64)  # most of the least hashes of windows over a place
    reach[a.start + window - k] = a.least
    over = sliding(reach, window - k + 1, least=False)[: len(a.gram)]
    place = np.flatnonzero(over == a.gram)
    row, h = s.row()[place], a.gram[place]
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    first = np.flatnonzero(np.concatenate([[True], (row[1:] != row[:-1]) | (h[1:] != h[:-1])]))
    return row[first], h[first], np.diff(np.append(first, len(row)))


def runs(start: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last of each run of neighbouring starts of one row, as indices into ``start``."""
    if not len(start):
        return start, start
    breaks = np.flatnonzero((np.diff(start) != 1) | (np.diff(row) != 0))
    return np.concatenate([[0], breaks + 1]), np.concatenate([breaks, [len(start) - 1]])


def refine(table: DataFrame, unit: str, window: int, k: int, label: str) -> DataFrame:
    """Keep the stretches of ``table`` whose windows have anchors that occur at least twice in it.

    ``table`` has ``doc_id long, key long, start long, body binary``; so has the result, with shorter bodies.
    Counts are added up before the shuffle; what goes back is a plain join that Spark can split where an anchor is hot.
    """
    read, limit = UNITS[unit], 1 << (20 if unit == "bytes" else 21)
    table = table.select("doc_id", "key", "start", "body", F.xxhash64("doc_id", "key", "start").alias("seg"))

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "body", limit):
                row, h, n = anchor_counts(read(batch.column("body")), window, k)
                yield pa.RecordBatch.from_arrays([as_long(h), batch.column("seg").take(pa.array(row)), pa.array(n, pa.int64())], names=["h", "seg", "n"])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "body", limit):
                s = read(batch.column("body"))
                a = anchored(s, window, k)
                hit = batch.column("hits")
                of = np.repeat(np.arange(batch.num_rows), np.asarray(pc.list_value_length(hit)))
                salt = np.uint64(0x9E3779B97F4A7C15)
                again = np.asarray(hit.flatten()).astype(np.int64).view(np.uint64) ^ (of.astype(np.uint64) * salt)
                live = np.isin(a.least ^ (a.row.astype(np.uint64) * salt), again)
                start, row = a.start[live], a.row[live]
                lo, hi = runs(start, row)
                row, lo, hi = row[lo], start[lo], start[hi] + window
                at = pa.array(row)
                begin = np.asarray(batch.column("start"))[row] + lo - s.offset[row]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(at), batch.column("key").take(at), pa.array(begin, pa.int64()), s.cut(lo, hi)], names=["doc_id", "key", "start", "body"])

    found = written(table.select("seg", "body").mapInArrow(emit, "h long, seg long, n long"), f"{label}-anchors")
    again = written(found.groupBy("h").agg(F.sum("n").alias("n")).where("n > 1").select("h"), f"{label}-again")
    hits = found.join(again, "h").groupBy("seg").agg(F.collect_list("h").alias("hits"))
    return written(table.join(hits, "seg").select("doc_id", "key", "start", "body", "hits").mapInArrow(cut, "doc_id long, key long, start long, body binary"), f"{label}-stretches")


def bodies(docs: DataFrame) -> DataFrame:
    """Documents as one stretch each. ``key`` tells rows apart; equal rows share it and have equal results."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("key"), F.lit(0).cast("long").alias("start"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("body"))


def distinct(stretches: DataFrame, label: str) -> tuple[DataFrame, DataFrame]:
    """Stretches with a 128-bit digest; distinct stretches with the number of their places."""
    tagged = stretches.withColumns({"d1": F.xxhash64("body"), "d2": F.xxhash64(F.lit(1), "body", F.lit(2))})
    once = tagged.groupBy("d1", "d2").agg(F.count("*").alias("places"), F.first("body").alias("body"))
    return tagged, written(once, f"{label}-distinct")


def counted_windows(table: DataFrame, unit: str, window: int, label: str) -> DataFrame:
    """(d1, d2, lo, hi): spans of repeated windows of the bodies that have one place only.

    ``table`` has ``d1 long, d2 long, at int, places long, body binary``: parts of distinct stretches, none of whose
    windows comes twice. Every window is counted under a 128-bit hash, weighed by its stretch's places.
    """
    read = UNITS[unit]

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "body", 1 << 20):
                s = read(batch.column("body"))
                if len(s.hash) < window:
                    continue
                start = np.flatnonzero(s.left() >= window)
                row = s.row()[start]
                of = pa.array(row)
                at = np.asarray(batch.column("at"))[row] + start - s.offset[row]
                both = [as_long(Rolling(h).window(start, window)) for h in (s.hash, s.second())]
                yield pa.RecordBatch.from_arrays([*both, *(batch.column(x).take(of) for x in ("d1", "d2", "places")), pa.array(at.astype(np.int32))], names=["w1", "w2", "d1", "d2", "places", "at"])

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            listed = batch.column("ats")
            row = np.repeat(np.arange(batch.num_rows), np.asarray(pc.list_value_length(listed)))
            at = np.asarray(listed.flatten()).astype(np.int64)
            order = np.lexsort((at, row))
            row, at = row[order], at[order]
            lo, hi = runs(at, row)
            of = pa.array(row[lo])
            yield pa.RecordBatch.from_arrays([batch.column("d1").take(of), batch.column("d2").take(of), pa.array(at[lo]), pa.array(at[hi] + window)], names=["d1", "d2", "lo", "hi"])

    each = written(table.mapInArrow(windows, "w1 long, w2 long, d1 long, d2 long, places long, at int"), f"{label}-windows")
    again = written(each.groupBy("w1", "w2").agg(F.sum("places").alias("n")).where("n > 1").select("w1", "w2"), f"{label}-repeated")
    single = each.where("places = 1").join(again, ["w1", "w2"]).groupBy("d1", "d2").agg(F.collect_list("at").alias("ats"))
    return single.mapInArrow(spans, "d1 long, d2 long, lo long, hi long")


def spans_by_document(tagged: DataFrame, found: DataFrame) -> DataFrame:
    """Spans of distinct stretches carried to all their places: (doc_id, key, spans). ``hi`` null: the whole of it."""
    placed = tagged.select("doc_id", "key", "start", "d1", "d2", "n").join(found, ["d1", "d2"])
    span = F.struct((F.col("start") + F.col("lo")).alias("lo"), (F.col("start") + F.coalesce("hi", "n")).alias("hi"))
    return placed.groupBy("doc_id", "key").agg(F.collect_list(span).alias("spans"))


def covered(batch: pa.RecordBatch, offset: np.ndarray, total: int) -> np.ndarray:
    """Which of ``total`` symbols of the batch lie in the spans of their rows."""
    listed = pc.fill_null(pc.list_value_length(batch.column("spans")), 0)
    row = np.repeat(np.arange(batch.num_rows), np.asarray(listed))
    flat = batch.column("spans").flatten()
    edge = np.zeros(total + 1, dtype=np.int64)
    if len(flat):
        np.add.at(edge, offset[row] + np.asarray(flat.field("lo")), 1)
        np.add.at(edge, offset[row] + np.asarray(flat.field("hi")), -1)
    return np.cumsum(edge[:-1]) > 0


