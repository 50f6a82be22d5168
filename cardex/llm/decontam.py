"""Benchmark decontamination: every training passage queries a BM25 index of the test items by block-max WAND.

Items are indexed by the words they hold (lower case, punctuation stripped at the ends). An item's BM25 impacts are divided by
the score the item has for its own words, so a passage's score says which share of the item it covers and one threshold fits
all items. Postings are cut into blocks that know their largest impact. A passage is a stretch of twice the longest
item of an index, every one such length, so each place an item can stand is inside one passage. A passage whose impacts
reach the threshold in no range of items (by the largest of each range) is passed over in one vectorised step; for the others WAND moves a pivot over the
postings, skips blocks whose maxima are too low and scores the rest in full, returning all items above the threshold.
What is retrieved is verified: ``overlap`` of the five-word shingles of the item's question, and of the words of its
answer (its last sentence, where it has several), must stand in the passage.

Items are indexed by length class (powers of two), and read in blocks of at most ``index_bytes`` of text, one pass over the documents
for each block, so the index a task holds is bounded. Defined results: null or empty texts have no passage and are clean; null or wordless
items are never found; items under five words have one shingle, all their words; equal items are all reported; an empty benchmark
leaves every document clean. Only ``doc_id`` and ``text`` of documents and ``item_id`` and ``text`` of items are read.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, slices

PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
WORD_BYTES = re.compile(r"[^\x20\x09-\x0D]+")
#: Memory of the table of largest impacts by term and range of items.
RANGE_BYTES = 32 << 20


def plain(word: str) -> str:
    return word.lower().strip(PUNCTUATION)


@dataclass
class Item:
    number: int
    words: list[str]
    question: list[str]
    answer: set[str]

    def shingles(self, width: int) -> set[tuple[str, ...]]:
        w = self.question
        return {tuple(w)} if len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)}


def item(number: int, text: str | None) -> Item:
    raw = [w for w in WORD_BYTES.findall(text or "") if plain(w)]
    ends = [i for i, w in enumerate(raw[:-1]) if w[-1] in ".?!"]
    cut = ends[-1] + 1 if ends and len(raw) - ends[-1] - 1 >= 3 else len(raw)
    words = [plain(w) for w in raw]
    return Item(number, words, words[:cut], set(words[cut:]))


@dataclass
class Index:
    """Postings of one length class: per term the items (ascending), their impacts, and the maxima of blocks."""

    items: list[Item]
    width: int
    block: int = 8
    span: int = 0
    term: dict[str, int] = field(default_factory=dict)
    places: list[list[int]] = field(default_factory=list)
    impacts: list[list[float]] = field(default_factory=list)
    maxima: list[list[float]] = field(default_factory=list)
    bound: np.ndarray | None = None
    ranged: np.ndarray | None = None  # largest impact of each term in each range of items
    wanted: list[set[tuple[str, ...]]] = field(default_factory=list)

    def __post_init__(self) -> None:
        k1, b, n = 1.2, 0.75, len(self.items)
        mean = sum(len(x.words) for x in self.items) / n
        self.span = max(len(x.words) for x in self.items)
        found = defaultdict(list)
        for x in self.items:
            for w in set(x.words):
                found[w].append(x)
        rare = {w: np.log(1 + (n - len(v) + 0.5) / (len(v) + 0.5)) for w, v in found.items()}
        rows = defaultdict(list)
        for at, x in enumerate(self.items):
            tf = Counter(x.words)
            gain = {w: rare[w] * f * (k1 + 1) / (f + k1 * (1 - b + b * len(x.words) / mean)) for w, f in tf.items()}
            own = sum(gain.values())
            for w, g in gain.items():
                rows[w].append((at, g / own))
        for w, postings in rows.items():
            self.term[w] = len(self.places)
            self.places.append([p for p, _ in postings])
            self.impacts.append([g for _, g in postings])
            self.maxima.append([max(g for _, g in postings[i : i + self.block]) for i in range(0, len(postings), self.block)])
        self.bound = np.array([max(m) for m in self.maxima])
        ranges = max(1, min(-(-n // 3), RANGE_BYTES // (4 * len(self.places))))
        self.ranged = np.zeros((len(self.places), ranges), dtype=np.float32)
        for t, (places, gains) in enumerate(zip(self.places, self.impacts)):
            np.maximum.at(self.ranged[t], np.asarray(places) * ranges // n, np.asarray(gains, dtype=np.float32))
        self.wanted = [x.shingles(self.width) for x in self.items]

    def hopeful(self, passage: np.ndarray, term: np.ndarray, threshold: float, at_once: int = 1 << 22) -> list[int]:
        """Passages (sorted, one row a term) that may reach the threshold in some range of items."""
        first = np.flatnonzero(np.concatenate([[True], passage[1:] != passage[:-1]])) if len(passage) else np.zeros(0, dtype=np.int64)
        ends, found = np.append(first, len(passage)), []
        cuts = [0, *(np.flatnonzero(np.diff(first * self.ranged.shape[1] // at_once)) + 1), len(first)]
        for a, b in zip(cuts, cuts[1:]):
            if b > a:
                most = np.add.reduceat(self.ranged[term[ends[a] : ends[b]]], first[a:b] - ends[a], axis=0).max(axis=1)
                found += passage[first[a:b][most >= threshold - 1e-4]].tolist()  # single precision: some slack
        return found

    def search(self, terms: list[int], threshold: float) -> list[int]:
        """All items whose score for the terms is at least the threshold, by block-max WAND."""
        eps, end = 1e-9, len(self.items)
        at = {t: 0 for t in terms}
        live = [(self.places[t][0], t) for t in terms]
        found = []
        while live:
            live.sort()
            total, pivot = 0.0, -1
            for p, (_, t) in enumerate(live):
                total += self.bound[t]
                if total >= threshold - eps:
                    pivot = p
                    break
            if pivot < 0:
                break
            goal = live[pivot][0]
            while pivot + 1 < len(live) and live[pivot + 1][0] == goal:
                pivot += 1
            most, horizon = 0.0, live[pivot + 1][0] if pivot + 1 < len(live) else end
            for _, t in live[: pivot + 1]:
                places, i = self.places[t], at[t]
                b = i // self.block
                while places[min((b + 1) * self.block, len(places)) - 1] < goal and (b + 1) * self.block < len(places):
                    b += 1
                last = places[min((b + 1) * self.block, len(places)) - 1]
                if last >= goal:
                    most += self.maxima[t][b]
                    horizon = min(horizon, last + 1)
            if most >= threshold - eps:
                score = 0.0
                if live[0][0] == goal:
                    for _, t in live[: pivot + 1]:
                        score += self.impacts[t][at[t]]
                    if score >= threshold - eps:
                        found.append(goal)
                    target = goal + 1
                else:
                    target = goal
            else:
                target = max(horizon, goal + 1)
            moved = []
            for p, (place, t) in enumerate(live):
                if p <= pivot and place < target:
                    places, i = self.places[t], at[t]
                    while i < len(places) and places[i] < target:
                        i += 1
                    at[t] = i
                    if i == len(places):
                        continue
                    place = places[i]
                moved.append((place, t))
            live = moved
        return found

    def verified(self, at: int, words: list[str], overlap: float) -> bool:
        x = self.items[at]
        want = self.wanted[at]
        if not x.question:
            return False
        size = min(self.width, len(x.question))
        have = {tuple(words[i : i + size]) for i in range(len(words) - size + 1)}
        if len(want & have) < overlap * len(want):
            return False
        return not x.answer or len(x.answer & set(words)) >= overlap * len(x.answer)


def indexes(items: list[tuple[int, str | None]], width: int) -> list[Index]:
    """One index for each length class of the items that have a word."""
    classes = defaultdict(list)
    for number, text in items:
        x = item(number, text)
        if x.words and number is not None:
            classes[max(6, (len(x.words) - 1).bit_length())].append(x)
    return [Index(v, width) for _, v in sorted(classes.items())]


def scan(text: pa.Array, index: Index, threshold: float, overlap: float) -> dict[int, set[int]]:
    """Row -> numbers of the items found in its passages."""
    words = Words(text)
    plain_entries = pc.utf8_trim(pc.utf8_lower(words.entries), characters=PUNCTUATION)
    empty = np.asarray(pc.binary_length(plain_entries)) == 0
    real = ~empty[words.code] if len(words.code) else np.zeros(0, dtype=bool)
    code, row = words.code[real], words.row()[real]
    known = np.array([index.term.get(w, -1) for w in plain_entries.to_pylist()], dtype=np.int64)
    found: dict[int, set[int]] = defaultdict(set)
    if not len(code):
        return found
    offset = np.searchsorted(row, np.arange(words.rows + 1))
    step = index.span
    place = np.arange(len(code)) - offset[row]
    per_row = np.maximum(1, -(-np.diff(offset) // step))
    base = np.concatenate([[0], np.cumsum(per_row)])
    window = base[row] + place // step
    term = known[code]
    hit = np.flatnonzero(term >= 0)
    # a word belongs to the passage that starts in its own stretch and to the one that starts a stretch before
    here, before = window[hit], window[hit][place[hit] >= step] - 1
    terms = len(index.places)
    key = np.unique(np.concatenate([here * terms + term[hit], before * terms + term[hit][place[hit] >= step]]))
    passage, term_of = key // terms, key % terms
    for p in index.hopeful(passage, term_of, threshold):
        lo, hi = np.searchsorted(passage, [p, p + 1])
        retrieved = index.search(term_of[lo:hi].tolist(), threshold)
        if retrieved:
            r = int(np.searchsorted(base, p, side="right") - 1)
            start = offset[r] + (p - base[r]) * step
            stretch = plain_entries.take(pa.array(code[start : min(start + 2 * step, offset[r + 1])])).to_pylist()
            found[r] |= {index.items[at].number for at in retrieved if index.verified(at, stretch, overlap)}
    return found


def _blocks(benchmark: DataFrame, index_bytes: int) -> Iterator[list[tuple[int, str | None]]]:
    held, block = 0, []
    for r in benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").orderBy("item_id").toLocalIterator():
        if block and held + len(r["text"] or "") > index_bytes:
            yield block
            held, block = 0, []
        block.append((r["item_id"], r["text"]))
        held += len(r["text"] or "")
    yield block


def _pass(docs: DataFrame, items: list[tuple[int, str | None]], width: int, threshold: float, overlap: float) -> DataFrame:

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        built = indexes(items, width)
        for whole in batches:
            for batch in slices(whole):
                found: list[set[int]] = [set() for _ in range(batch.num_rows)]
                for index in built:
                    for r, numbers in scan(batch.column("text"), index, threshold, overlap).items():
                        found[r] |= numbers
                listed = pa.array([sorted(x) for x in found], pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in batch.schema.names if x != "text"), listed], names=[*(x for x in batch.schema.names if x != "text"), "item_ids"])

    kinds = ", ".join(f"{n} {t}" for n, t in docs.dtypes if n != "text")
    return docs.mapInArrow(kernel, f"{kinds}, item_ids array<long>")


def find(docs: DataFrame, benchmark: DataFrame, width: int = 5, threshold: float = 0.6, overlap: float = 0.8, index_bytes: int = 16 << 20) -> DataFrame:
    """``doc_id, key, item_ids, contaminated`` of every document."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("key"), "text")
    parts = [_pass(docs, block, width, threshold, overlap) for block in _blocks(benchmark, index_bytes)]
    found = parts[0]
    if len(parts) > 1:
        # rows of one doc_id and text have equal findings; the first part keeps one row for each of them
        more = reduce(DataFrame.unionByName, parts[1:]).where(F.size("item_ids") > 0).groupBy("doc_id", "key").agg(F.array_distinct(F.flatten(F.collect_list("item_ids"))).alias("more"))
        found = found.alias("f").join(more.alias("m"), F.col("f.doc_id").eqNullSafe(F.col("m.doc_id")) & (F.col("f.key") == F.col("m.key")), "left")
        found = found.select("f.doc_id", "f.key", F.array_sort(F.array_union("item_ids", F.coalesce("more", F.array().cast("array<long>")))).alias("item_ids"))
    return found.withColumn("contaminated", F.size("item_ids") > 0)


def clean(docs: DataFrame, benchmark: DataFrame, width: int = 5, threshold: float = 0.6, overlap: float = 0.8, index_bytes: int = 16 << 20) -> DataFrame:
    """The rows of ``docs`` without a benchmark item, all columns; one narrow pass for each block of items."""
    schema = docs.schema
    for block in _blocks(benchmark, index_bytes):

        def kernel(batches: Iterator[pa.RecordBatch], items: list[tuple[int, str | None]] = block) -> Iterator[pa.RecordBatch]:
            built = indexes(items, width)
            for whole in batches:
                for batch in slices(whole):
                    dirty = np.zeros(batch.num_rows, dtype=bool)
                    for index in built:
                        for r, numbers in scan(batch.column("text"), index, threshold, overlap).items():
                            dirty[r] |= bool(numbers)
                    yield batch.filter(pa.array(~dirty))

        docs = docs.mapInArrow(kernel, schema)
    return docs
