"""Toxicity: logistic regression by FTRL-proximal over hashed word n-grams and skip-grams.

Features of a text are the *set* of its words, word pairs, word triples and pairs with one or two
words left out between, each hashed to one of ``2**bits`` coordinates. Words are lower-cased and
stripped of ASCII punctuation at their ends. The learner keeps two numbers per coordinate, gives
every coordinate its own rate, and its L1 term leaves most weights at exactly zero, so the model is
a short list of (coordinate, weight) pairs that travels inside the scoring task.

Defined results: a null or empty text has no feature, its score is the bias alone; a repeated
feature counts once; label rows with a null ``toxic`` are not learned from, of several for one
document the largest counts; with no usable label the
model is empty and every score is 0.5 less a hair, so nothing is rejected. Only ``doc_id`` and
``text`` are read, so further columns of any name do no harm.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, hashes, learnable, mixed, slices

#: ASCII characters stripped from both ends of a word.
PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


@dataclass(frozen=True)
class Model:
    bits: int
    bias: float
    coordinate: np.ndarray  # sorted, those with a weight other than zero
    weight: np.ndarray


def grams(text: pa.Array, bits: int, orders: tuple[int, ...] = (1, 2, 3), skips: tuple[int, ...] = (1, 2)) -> tuple[np.ndarray, np.ndarray]:
    """(row, coordinate) of every feature occurrence of a column of texts."""
    words = Words(text)
    plain = pc.utf8_trim(pc.utf8_lower(words.entries), characters=PUNCTUATION)
    h = hashes(plain)[words.code] if len(words.code) else np.zeros(0, dtype=np.uint64)
    row, left = words.row(), words.left()
    rows, values = [], []

    def put(ahead: int, value: np.ndarray) -> None:
        fits = left[: len(value)] > ahead
        rows.append(row[: len(value)][fits])
        values.append(value[fits])

    chained = h
    for n in range(1, max(orders) + 1):
        if n > 1:
            chained = mixed(chained[:-1] * np.uint64(3) + h[n - 1 :]) if len(chained) else chained
        if n in orders:
            put(n - 1, chained)
    for s in skips:
        put(s + 1, mixed(h[: max(0, len(h) - s - 1)] * np.uint64(5 + 2 * s) + h[s + 1 :]))
    return np.concatenate(rows), (np.concatenate(values) >> np.uint64(64 - bits)).astype(np.int64)


def features(docs: DataFrame, bits: int) -> DataFrame:
    """``doc_id`` and the sorted set of its coordinates, packed (``unpacked`` reads it); for the bounded training sample."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                row, at = grams(batch.column("text"), bits)
                key = np.unique((row << bits) | at)
                offset = np.searchsorted(key, np.arange(batch.num_rows + 1) << bits)
                at = (key & ((1 << bits) - 1)).astype("<i4")
                packed = pa.array([zlib.compress(np.diff(at[lo:hi], prepend=np.int32(0)).tobytes(), 1) for lo, hi in zip(offset[:-1], offset[1:])], pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), packed], names=["doc_id", "toxic", "at"])

    return docs.select("doc_id", "text", "toxic").mapInArrow(kernel, "doc_id long, toxic int, at binary")


def unpacked(packed: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(zlib.decompress(packed), dtype="<i4"))


def ftrl(rows: list[tuple[bytes, int]], bits: int, alpha: float = 0.3, beta: float = 1.0, l1: float = 12.0, l2: float = 1.0, steps: int = 32_000) -> Model:
    """Fit by follow-the-regularised-leader with a proximal term; ``rows`` are (packed coordinates, label), each seen equally often."""
    size = 1 << bits
    z, n = np.zeros(size + 1), np.zeros(size + 1)  # the last one is the bias, without L1

    def weights(at: np.ndarray) -> np.ndarray:
        zz = z[at]
        w = -(zz - np.sign(zz) * l1) / ((beta + np.sqrt(n[at])) / alpha + l2)
        w[np.abs(zz) <= l1] = 0.0
        w[-1] = -zz[-1] / ((beta + np.sqrt(n[at[-1]])) / alpha)
        return w

    order = np.random.default_rng(7)
    for _ in range(-(-steps // max(1, len(rows)))):
        for i in order.permutation(len(rows)):
            at, label = np.append(unpacked(rows[i][0]), size), rows[i][1]
            w = weights(at)
            g = 1.0 / (1.0 + np.exp(-np.clip(w.sum(), -35, 35))) - label
            seen = n[at]
            z[at] += g - (np.sqrt(seen + g * g) - np.sqrt(seen)) / alpha * w
            n[at] = seen + g * g
    w = weights(np.arange(size + 1))
    keep = np.flatnonzero(w[:-1])
    return Model(bits, float(w[-1]) if rows else -1e-6, keep, w[keep])


def train(docs: DataFrame, labels: DataFrame, bits: int = 20, sample: int = 8000, **rates: float) -> Model:
    """Fit on at most ``sample`` labelled rows outside the held-out fifth, chosen by hash of ``doc_id``."""
    chosen = learnable(labels, "toxic", sample)
    # at most `sample` rows of two numbers: small whatever the size of the corpus
    near = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("id"))
    got = sorted((tuple(r) for r in features(near, bits).collect()), key=lambda r: (r[0], r[2]))
    return ftrl([(at, int(y)) for _, y, at in got], bits, **rates)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """``doc_id``, ``score`` (probability of toxic), ``n_active`` (features with a weight) of every whole text."""
    size = 1 << model.bits
    bias, coordinate, weight = model.bias, model.coordinate, model.weight

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(size, dtype=np.float32)
        table[coordinate] = weight
        for whole in batches:
            for batch in slices(whole):
                row, at = grams(batch.column("text"), model.bits)
                live = np.flatnonzero(table[at])
                key = np.unique((row[live] << model.bits) | at[live])
                row, at = key >> model.bits, key & (size - 1)
                total = bias + np.bincount(row, weights=table[at].astype(float), minlength=batch.num_rows)
                p = 1.0 / (1.0 + np.exp(-np.clip(total, -35, 35)))
                active = np.bincount(row, minlength=batch.num_rows)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(p), pa.array(active, pa.int64())], names=["doc_id", "score", "n_active"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(kernel, "doc_id long, score double, n_active long")


def reject(docs: DataFrame, model: Model, threshold: float = 0.5) -> DataFrame:
    """The documents scored below ``threshold``, unchanged; a narrow pass, no join and no shuffle."""
    size = 1 << model.bits
    bias, coordinate, weight = model.bias, model.coordinate, model.weight

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(size, dtype=np.float32)
        table[coordinate] = weight
        for whole in batches:
            for batch in slices(whole):
                row, at = grams(batch.column("text"), model.bits)
                live = np.flatnonzero(table[at])
                key = np.unique((row[live] << model.bits) | at[live])
                total = bias + np.bincount(key >> model.bits, weights=table[key & (size - 1)].astype(float), minlength=batch.num_rows)
                yield batch.filter(pa.array(total < np.log(threshold / (1 - threshold))))

    return docs.mapInArrow(kernel, docs.schema)
