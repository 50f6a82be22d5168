"""Repetition rules: a suffix array of each text's words, its common-prefix intervals, and limits on them.

All texts of a batch share one suffix array in which the row is the most significant symbol, so no repeat
crosses texts. It is built by prefix doubling: suffixes are ranked by their first word, then by 2, 4, 8 ...
words, and only suffixes still tied take part in the next round. The ranks of every round are kept, and the
common prefix of two neighbours is read off them from the longest round down. Runs of neighbours with a
common prefix of at least ``min_repeat`` words form intervals; those with different words before are the
maximal repeated substrings. The union of their spans and the longest of them are limited.

Defined results: a null or empty text has no words, every measure 0, and is not kept because it has under
50 words. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, slices

SYMBOLS = r"[#*$%&|<>]"


class Suffixes:
    """Suffix array and neighbouring common prefixes of the words of every row."""

    def __init__(self, words: Words):
        n = len(words.code)
        left = words.left()
        _, rank = np.unique(words.row() * (len(words.entries) + 1) + words.code, return_inverse=True)
        counts = np.bincount(rank) if n else np.zeros(0, dtype=np.int64)
        rank = (np.cumsum(counts) - counts)[rank] if n else rank  # a group's rank is the place of its first suffix
        self.rounds, width = [rank], 1
        tied = np.flatnonzero(counts[self._dense(rank)] > 1) if n else np.zeros(0, dtype=np.int64)
        while len(tied):
            more = left[tied] > width
            second = np.where(more, rank[np.minimum(tied + width, n - 1)] + 1, 0)
            order = np.lexsort((second, rank[tied]))
            tied, second = tied[order], second[order]
            first = rank[tied]
            starts = np.flatnonzero(np.concatenate([[True], first[1:] != first[:-1]]))  # of the old groups
            own = np.concatenate([[True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])])
            place = np.arange(len(tied)) - np.repeat(starts, np.diff(np.append(starts, len(tied)))) + first
            at = np.flatnonzero(own)
            fresh = np.repeat(place[at], np.diff(np.append(at, len(tied))))
            rank = rank.copy()
            rank[tied] = fresh
            self.rounds.append(rank)
            size = np.diff(np.append(at, len(tied)))
            tied, width = tied[np.repeat(size, size) > 1], width * 2
        self.order = np.empty(n, dtype=np.int64)
        self.order[rank] = np.arange(n)
        self.common = self._common(left)

    @staticmethod
    def _dense(rank: np.ndarray) -> np.ndarray:
        return np.unique(rank, return_inverse=True)[1]

    def _common(self, left: np.ndarray) -> np.ndarray:
        """Words shared by each suffix with the one before it in the order."""
        n = len(self.order)
        common = np.zeros(n, dtype=np.int64)
        if n < 2:
            return common
        near = np.flatnonzero(self.rounds[0][self.order[1:]] == self.rounds[0][self.order[:-1]]) + 1
        a, b = self.order[near - 1], self.order[near]
        got, room = np.zeros(len(near), dtype=np.int64), np.minimum(left[a], left[b])
        for k in range(len(self.rounds) - 1, -1, -1):
            rank, width = self.rounds[k], 1 << k
            # equal ranks of round k mean `width` equal words: an end of text within them would have told the two apart
            fits = np.flatnonzero(got + width <= room)
            same = fits[rank[a[fits] + got[fits]] == rank[b[fits] + got[fits]]]
            got[same] += width
        common[near] = got
        return common

    def best(self) -> np.ndarray:
        """For each word, the longest string starting there that starts elsewhere in the row too."""
        most = np.zeros(len(self.order), dtype=np.int64)
        after = np.append(self.common[1:], 0)
        most[self.order] = np.maximum(self.common, after)
        return most

    def intervals(self, code: np.ndarray, row: np.ndarray, least: int) -> list[tuple[int, int, int]]:
        """(row, words, occurrences) of each maximal repeated substring of at least ``least`` words."""
        before = np.where((np.arange(len(code)) > 0) & (np.concatenate([[-1], row[:-1]]) == row), np.concatenate([[-1], code[:-1]]), -1)[self.order]
        differ = np.concatenate([[0], np.cumsum((before[1:] != before[:-1]) | (before[1:] < 0))]) if len(code) else np.zeros(0)
        found: list[tuple[int, int, int]] = []
        hits = np.flatnonzero(self.common >= least)
        stack: list[tuple[int, int]] = []  # (first place, common prefix)

        def close(to: int, end: int) -> int:
            lo = end
            while stack and stack[-1][1] > to:
                lo, words = stack.pop()
                if differ[end] > differ[lo]:
                    found.append((int(row[self.order[lo]]), words, end - lo + 1))
            return lo

        last = -2
        for j in hits.tolist():
            words = int(self.common[j])
            if j != last + 1:
                close(0, last)
                lo = j - 1
            else:
                lo = close(words, last)
                lo = lo if lo != last else j - 1
            if not stack or stack[-1][1] < words:
                stack.append((lo, words))
            last = j
        close(0, last)
        return found


def _union(start: np.ndarray, width: np.ndarray, total: int) -> np.ndarray:
    """Which of ``total`` words lie in one of the spans."""
    edge = np.zeros(total + 1, dtype=np.int64)
    np.add.at(edge, start, 1)
    np.add.at(edge, start + width, -1)
    return np.cumsum(edge[:-1]) > 0


def measures(text: pa.Array, min_repeat: int) -> dict[str, np.ndarray]:
    text = pc.fill_null(text, "")
    words = Words(text)
    rows, row, n = words.rows, words.row(), len(words.code)

    def per_row(flag: np.ndarray) -> np.ndarray:
        return np.bincount(row, weights=flag, minlength=rows).astype(np.int64)

    chars = np.asarray(pc.utf8_length(words.entries), dtype=float)
    symbols = np.asarray(pc.count_substring_regex(words.entries, SYMBOLS), dtype=float)
    line = pc.split_pattern(text, "\n")
    ends = np.asarray(line.offsets, dtype=np.int64)
    coded = line.values.dictionary_encode()
    blank = np.asarray(pc.binary_length(pc.ascii_trim_whitespace(coded.dictionary))) == 0
    line_row, line_code = np.repeat(np.arange(rows), np.diff(ends)), np.asarray(coded.indices, dtype=np.int64)
    real = ~blank[line_code] if len(line_code) else np.zeros(0, dtype=bool)
    span = len(coded.dictionary) + 1
    once = np.unique(line_row[real] * span + line_code[real]) // span
    suffixes = Suffixes(words)
    best = suffixes.best()
    triple = np.flatnonzero(best >= 3)
    wide = np.flatnonzero(best >= min_repeat)
    intervals = suffixes.intervals(words.code, row, min_repeat)
    longest, maximal = np.zeros(rows, dtype=np.int64), np.zeros(rows, dtype=np.int64)
    for r, length, _ in intervals:
        longest[r] = max(longest[r], length)
        maximal[r] += 1
    return {
        "n_words": words.count,
        "word_chars": per_row(chars[words.code]),
        "n_symbols": per_row(symbols[words.code]),
        "n_dup_lines": np.bincount(line_row[real], minlength=rows) - np.bincount(once, minlength=rows),
        "n_repeat_words": per_row(_union(triple, np.full(len(triple), 3), n)),
        "covered_words": per_row(_union(wide, best[wide], n)),
        "longest_repeat": longest,
        "n_maximal": maximal,
    }


def judge(docs: DataFrame, min_repeat: int = 8, max_covered: float = 0.4, max_longest: int = 60) -> DataFrame:
    """Measures and verdict of every whole text.

    ``kept`` is false when a text fails the base rules, when maximal repeats of ``min_repeat`` words or more cover
    over ``max_covered`` of its words, or when one of them has over ``max_longest`` words.
    """
    longs = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "covered_words", "longest_repeat", "n_maximal"]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                m = measures(batch.column("text"), min_repeat)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(m[x], pa.int64()) for x in longs)], names=["doc_id", *longs])

    measured = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(kernel, "doc_id long, " + ", ".join(f"{x} long" for x in longs))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    fine = (F.col("covered_words") <= max_covered * F.col("n_words")) & (F.col("longest_repeat") <= max_longest)
    return measured.select("*", failed.alias("base_failed"), (~failed & fine).alias("kept"))
