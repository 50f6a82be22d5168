"""Shared pieces of the training-data operators: words, hashes, batches, written tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of characters other than space and the five controls U+0009 to U+000D.
WORD = r"[^\x20\x09-\x0D]+"
#: Texts handled at once by a vectorised kernel, in bytes.
SLICE_BYTES = 3 << 20
MASK = (1 << 64) - 1


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def held_out(doc_id: Column) -> Column:
    """True for the fifth of the rows that no model may learn from; false for a null ``doc_id``."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def learnable(labels: DataFrame, name: str, sample: int) -> DataFrame:
    """``id`` and its label ``name`` for at most ``sample`` labelled ids outside the held-out fifth, chosen by hash.

    Of repeated rows of one id the largest label counts; null ids and null labels are left out.
    """
    known = labels.select(F.col("doc_id").alias("id"), F.col(name).cast("int").alias(name)).where(F.col("id").isNotNull() & F.col(name).isNotNull())
    return known.where(~held_out(F.col("id"))).groupBy("id").agg(F.max(name).alias(name)).orderBy(F.xxhash64("id"), "id").limit(sample)


def free_name(docs: DataFrame, name: str) -> str:
    """``name``, made longer until no column of ``docs`` has it."""
    taken = {c.lower() for c in docs.columns}
    while name in taken:
        name += "_"
    return name


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh folder all executors share: below ``spark.checkpoint.dir``, or an own one where that is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if spark.sparkContext.master.startswith("local"):
            root = tempfile.mkdtemp(prefix="cardex-scratch-")
            spark.conf.set("spark.checkpoint.dir", root)
        else:
            root = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/cardex-scratch"
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex[:12]}"


#: Shuffle files of a query go as soon as it has ended; what it wrote needs them no more.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame, label: str) -> DataFrame:
    """Cut lineage: write ``df`` to the shared folder and read it back."""
    spark = df.sparkSession
    path, before = scratch(spark, label), spark.conf.get(CLEANUP, None)
    if before is not None:
        spark.conf.set(CLEANUP, "true")
    try:
        df.write.option("compression", "zstd").option("parquet.enable.dictionary", "false").parquet(path)
    finally:
        if before is not None:
            spark.conf.set(CLEANUP, before)
    table = spark.read.schema(df.schema).parquet(path)
    table._written_to = path
    return table


def forget(*tables: DataFrame) -> None:
    """Delete written tables that nothing will read again."""
    for table in tables:
        spark = table.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(table._written_to)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def slices(batch: pa.RecordBatch, text: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut an Arrow batch so that each piece holds about ``limit`` bytes of text (one row at least)."""
    if not batch.num_rows:
        return
    size = np.cumsum(np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0), dtype=np.int64))
    cut = np.flatnonzero(np.diff(size // limit)) + 1
    for lo, hi in zip([0, *cut], [*cut, batch.num_rows]):
        yield batch.slice(int(lo), int(hi - lo))


class Words:
    """Words of a column of texts as codes into a dictionary.

    ``offset[i]:offset[i+1]`` are the words of row ``i`` in ``code``; a null text has none.
    """

    def __init__(self, text: pa.Array):
        text = pc.fill_null(text, "")
        split = pc.ascii_split_whitespace(text)
        ends = np.asarray(split.offsets, dtype=np.int64)
        coded = split.values.slice(ends[0], ends[-1] - ends[0]).dictionary_encode()
        code = np.asarray(coded.indices, dtype=np.int64)
        self.entries: pa.Array = coded.dictionary
        ends = ends - ends[0]
        blank = np.flatnonzero(np.asarray(pc.binary_length(self.entries)) == 0)
        if len(blank):
            real = code != blank[0]
            before = np.concatenate([[0], np.cumsum(real)])
            code, ends = code[real], before[ends]
        self.code, self.offset, self.rows = code, ends, len(text)
        self.count = np.diff(ends)

    def row(self) -> np.ndarray:
        """The row of each word."""
        return np.repeat(np.arange(self.rows), self.count)

    def left(self) -> np.ndarray:
        """Words from each word to the end of its text, itself included."""
        return np.repeat(self.offset[1:], self.count) - np.arange(len(self.code))


def hashes(entries: pa.Array) -> np.ndarray:
    """64-bit hash of each entry of a dictionary."""
    return np.array([xxhash.xxh3_64_intdigest(x) for x in entries.cast(pa.large_binary()).to_pylist()], dtype=np.uint64)


def hashes2(entries: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit hashes of each entry."""
    both = [xxhash.xxh3_128_intdigest(x) for x in entries.cast(pa.large_binary()).to_pylist()]
    return np.array([x & MASK for x in both], dtype=np.uint64), np.array([x >> 64 for x in both], dtype=np.uint64)


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (constants of the public splitmix64 generator)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Odd multiplier of the window hash, and its powers' size at first.
BASE = np.uint64(0x9E3779B97F4A7C15)


class Rolling:
    """Hash of any window of a sequence of 64-bit symbols, from prefix sums modulo 2**64.

    The symbols are hashes themselves, so equal windows have equal values and others differ but by chance.
    """

    def __init__(self, symbol: np.ndarray):
        n = len(symbol)
        power = np.full(n + 1, BASE)
        power[0] = 1
        self.power = np.multiply.accumulate(power)
        inverse = np.full(n + 1, np.uint64(pow(int(BASE), -1, 1 << 64)))
        inverse[0] = 1
        self.inverse = np.multiply.accumulate(inverse)
        self.prefix = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(symbol * self.power[:n], out=self.prefix[1:])

    def window(self, start: np.ndarray, width: int | np.ndarray) -> np.ndarray:
        return mixed((self.prefix[start + width] - self.prefix[start]) * self.inverse[start])


def sliding(x: np.ndarray, width: int, least: bool = True) -> np.ndarray:
    """Minimum (or maximum) of every ``width`` neighbours, by doubling."""
    f, have = (np.minimum if least else np.maximum), 1
    while have * 2 <= width:
        x, have = f(x[:-have], x[have:]), have * 2
    return f(x[: len(x) - (width - have)], x[width - have :]) if have < width else x


def as_long(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64), pa.int64())
