"""Quality: regularised quadratic discriminant over transformed document statistics.

Each text becomes a short vector of statistics (lengths, diversity, shares of symbols, capitals,
digits and bars, repeated words and lines), each passed through a logarithm or logit so that it is
closer to a bell. Every class has a mean and a covariance shrunk towards the pooled one and towards
its scaled identity; their Cholesky factors are computed once and cached in the model. A text's score
is the posterior of class 1: the logistic of the difference of the two Gaussian log densities.

Defined results: a null or empty text has statistics of zero and is scored like any other; labels with
a null ``quality`` are not learned from, of several for one document the largest counts; with one class only, its share (0 or 1) is the score, and with
no labels 0.5. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, learnable, slices

STATISTICS = (
    "log_words", "word_length", "word_length_spread", "distinct_words", "pair_repeats", "symbols", "bars", "capitals", "exclamations",
    "digits", "lines_repeated", "words_a_line", "short_words", "stops", "end_marks", "other_bytes",
)


def _share(part: np.ndarray, whole: np.ndarray) -> np.ndarray:
    return part / np.maximum(whole, 1)


def _logit(share: np.ndarray, floor: float = 1e-3) -> np.ndarray:
    share = np.clip(share, 0, 1)
    return np.log((share + floor) / (1 - share + floor))


def statistics(text: pa.Array) -> np.ndarray:
    """One row of STATISTICS for each text."""
    text = pc.fill_null(text, "")
    words = Words(text)
    n, rows, row, code = words.count, words.rows, words.row(), words.code

    def summed(per_entry: np.ndarray) -> np.ndarray:
        return np.bincount(row, weights=per_entry[code], minlength=rows)

    def held(pattern: str) -> np.ndarray:
        return np.asarray(pc.count_substring_regex(words.entries, pattern), dtype=float)

    long = np.asarray(pc.utf8_length(words.entries), dtype=float)
    in_bytes = np.asarray(pc.binary_length(words.entries), dtype=float)
    chars, squares = summed(long), summed(long**2)
    mean = _share(chars, n)
    spread = np.sqrt(np.maximum(0, _share(squares, n) - mean**2))
    distinct = np.bincount(np.unique(row * (len(words.entries) + 1) + code) // (len(words.entries) + 1), minlength=rows)
    left = words.left()
    here = np.flatnonzero(left > 1)
    pair = np.sort((code[here] * 1_000_003 + code[here + 1]) * np.int64(rows + 1) + row[here])  # equal pairs of a row are neighbours
    again = pair[1:][pair[1:] == pair[:-1]] % np.int64(rows + 1)
    pairs_again = np.bincount(again[again >= 0], minlength=rows)[:rows]
    capitals, letters = held(r"[A-Z]"), held(r"[A-Za-z]")
    line = pc.split_pattern(text, "\n")
    ends = np.asarray(line.offsets, dtype=np.int64)
    n_lines = np.diff(ends)
    coded = line.values.dictionary_encode()
    line_row = np.repeat(np.arange(rows), n_lines)
    key = np.unique(line_row * (len(coded.dictionary) + 1) + np.asarray(coded.indices, dtype=np.int64))
    lines_once = np.bincount(key // (len(coded.dictionary) + 1), minlength=rows)
    columns = [
        np.log1p(n),
        np.log1p(mean),
        np.log1p(spread),
        _logit(_share(distinct, n)),
        _logit(_share(pairs_again, n)),
        _logit(_share(summed(held(r"[#*$%&<>]")), chars)),
        _logit(_share(summed(held(r"\|")), n)),
        _logit(_share(summed(capitals), summed(letters))),
        _logit(_share(summed(held(r"!")), n)),
        _logit(_share(summed(held(r"[0-9]")), chars)),
        _logit(_share(n_lines - lines_once, n_lines)),
        np.log1p(_share(n, n_lines)),
        _logit(_share(summed((long <= 3).astype(float)), n)),
        _logit(_share(summed((in_bytes <= 2).astype(float)), n)),
        _logit(_share(summed(held(r"[.?!]$")), n)),
        _logit(_share(summed(in_bytes - long), chars)),
    ]
    return np.column_stack(columns)


@dataclass(frozen=True)
class Discriminant:
    """Per class: log prior, mean, inverse of the Cholesky factor, log determinant; shared: centre and scale."""

    centre: np.ndarray
    scale: np.ndarray
    classes: tuple[tuple[float, np.ndarray, np.ndarray, float], ...]
    only: float | None = None

    def probability(self, x: np.ndarray) -> np.ndarray:
        if self.only is not None:
            return np.full(len(x), self.only)
        x = (x - self.centre) / self.scale
        low, high = (prior - 0.5 * (((x - mean) @ inverse.T) ** 2).sum(axis=1) - 0.5 * logdet for prior, mean, inverse, logdet in self.classes)
        return 1.0 / (1.0 + np.exp(-np.clip(high - low, -35, 35)))


def fit(x: np.ndarray, y: np.ndarray, to_pooled: float = 0.3, to_identity: float = 0.05) -> Discriminant:
    """Means and shrunk covariances of the two classes."""
    if len(set(y.tolist())) < 2:
        return Discriminant(np.zeros(len(STATISTICS)), np.ones(len(STATISTICS)), (), float(y[0]) if len(y) else 0.5)
    centre, scale = x.mean(axis=0), x.std(axis=0) + 1e-6
    x = (x - centre) / scale
    own = [np.cov(x[y == c], rowvar=False, bias=True) if (y == c).sum() > 1 else np.eye(x.shape[1]) for c in (0, 1)]
    pooled = sum((y == c).mean() * s for c, s in zip((0, 1), own))
    classes = []
    for c, s in zip((0, 1), own):
        s = (1 - to_pooled) * s + to_pooled * pooled
        s = (1 - to_identity) * s + to_identity * np.trace(s) / len(s) * np.eye(len(s))
        factor = np.linalg.cholesky(s)
        classes.append((float(np.log((y == c).mean())), x[y == c].mean(axis=0), np.linalg.inv(factor), float(2 * np.log(np.diag(factor)).sum())))
    return Discriminant(centre, scale, tuple(classes))


def _measured(docs: DataFrame, extra: str | None = None) -> DataFrame:
    kinds = "doc_id long, " + (f"{extra} int, " if extra else "") + "x array<double>"

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                x = statistics(batch.column("text"))
                listed = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel()))
                kept = [batch.column("doc_id"), *([batch.column(extra)] if extra else []), listed]
                yield pa.RecordBatch.from_arrays(kept, names=["doc_id", *([extra] if extra else []), "x"])

    return docs.mapInArrow(kernel, kinds)


def train(docs: DataFrame, labels: DataFrame, sample: int = 8000, **shrinkage: float) -> Discriminant:
    """Fit on at most ``sample`` labelled rows outside the held-out fifth, chosen by hash of ``doc_id``."""
    chosen = learnable(labels, "quality", sample)
    near = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("id")).select("doc_id", "text", "quality")
    got = sorted(((r["doc_id"], r["quality"], r["x"]) for r in _measured(near, "quality").collect()))
    return fit(np.array([x for _, _, x in got]).reshape(-1, len(STATISTICS)), np.array([y for _, y, _ in got], dtype=int), **shrinkage)


def score(docs: DataFrame, model: Discriminant) -> DataFrame:
    """``doc_id`` and ``score`` (posterior of good quality) of every whole text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                p = model.probability(statistics(batch.column("text")))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(p)], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(kernel, "doc_id long, score double")
