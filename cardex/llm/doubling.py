"""Substring removal over words: windows repeated at one length alone go on to twice that length.

Level by level (9, 18, 35 words for the usual target of 35), stretches whose windows repeat are kept and cut down;
what survives the shorter levels is judged at the target length, where each window of each distinct stretch is
counted under a 128-bit hash. Stretches that are equal as a whole are judged once and count as often as they occur.
Doubling ends at the target.

Defined results: a null text has no words; texts shorter than the window lose nothing; equal rows (even with one
``doc_id``) are different places, so each is a repeat of the other. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, slices, written
from .winnow import bodies, counted_windows, covered, distinct, refine, spans_by_document


def levels(target: int, first: int = 8) -> list[int]:
    """Lengths before the target, each about half of the next."""
    found = [-(-target // 2)]
    while found[-1] > 2 * first - 1:
        found.append(-(-found[-1] // 2))
    return found[::-1]


def repeated(stretches: DataFrame, window: int, label: str = "doubling") -> DataFrame:
    """(doc_id, key, spans): the words covered by windows that occur at least twice among ``stretches``."""
    tagged, once = distinct(stretches, label)
    some = counted_windows(once.select("d1", "d2", F.lit(0).alias("at"), "places", "body"), "words", window, label)
    whole = once.where("places > 1").select("d1", "d2", F.lit(0).cast("long").alias("lo"), F.lit(None).cast("long").alias("hi"))
    n = F.when(F.length("body") > 0, F.regexp_count(F.col("body").cast("string"), F.lit(" ")) + 1)
    return spans_by_document(tagged.withColumn("n", n.cast("long")), written(some.unionByName(whole), f"{label}-spans"))


def remove(docs: DataFrame, window: int = 35, text_out: bool = False) -> DataFrame:
    """Per document: ``doc_id, n_words, n_removed, kept_sha256`` and, if asked for, the words kept as ``kept_text``."""
    table = stretches = bodies(docs)
    for k in levels(window):
        stretches = refine(stretches, "words", window, k, f"doubling{k}")
    spans = written(repeated(stretches, window), "doubling-found")
    joined = table.join(spans.withColumnRenamed("doc_id", "of"), (F.col("of").eqNullSafe(F.col("doc_id"))) & (spans["key"] == table["key"]), "left").select("doc_id", "body", "spans")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for batch in slices(big, "body"):
                words = Words(batch.column("body").cast(pa.string()))
                gone = covered(batch, words.offset, len(words.code))
                kept = np.bincount(words.row()[~gone], minlength=batch.num_rows)
                ends = np.concatenate([[0], np.cumsum(kept)])
                left = words.entries.cast(pa.binary()).take(pa.array(words.code[~gone]))
                text = pc.binary_join(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), left), b" ")
                sha = [hashlib.sha256(x).hexdigest() for x in text.to_pylist()]
                columns = [batch.column("doc_id"), pa.array(words.count, pa.int64()), pa.array(words.count - kept, pa.int64()), pa.array(sha)]
                yield pa.RecordBatch.from_arrays([*columns, *([text.cast(pa.string())] if text_out else [])], names=["doc_id", "n_words", "n_removed", "kept_sha256", *(["kept_text"] if text_out else [])])

    return joined.mapInArrow(kernel, "doc_id long, n_words long, n_removed long, kept_sha256 string" + (", kept_text string" if text_out else ""))
