"""The stored chain: a base of segments in range buckets, one small sorted run for each step, and versions.

A step reads the segments it touches (its buckets of the base, found from the ranges kept with the state, and the runs), appends its new
rows and nothing else; the chain at a version is the base plus the runs up to it, ranked when read. Writing a step again replaces
its run, so replays change nothing. Compaction folds runs into a new base.

A row is told by id and vector: sent again, it changes nothing. An id that comes with another vector is a fault of the source, and
``sources.descriptors.accepted_and_rejected`` tells such rows within a step.

Each state is a file of its own with the next number, renamed into place; the highest number counts. A writer that stops half-way leaves
the state before, and an unfinished file that nobody reads.
"""

from __future__ import annotations

import json
import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.files import write_segmented
from .chain import Chain, deepened, directory, keyed, ranked
from .ingest import arriving

EMPTY = {"base": 0, "runs": [], "p": [], "r": 1, "hot": 0, "ranges": []}


class Store:
    def __init__(self, spark: SparkSession, path: str, buckets: int = 8):
        self.spark, self.path, self.buckets = spark, path.rstrip("/"), buckets

    def _fs(self):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), self.spark._jvm.org.apache.hadoop.fs.Path

    def _latest(self) -> int:
        fs, at = self._fs()
        if not fs.exists(at(self.path)):
            return 0
        names = [f.getPath().getName() for f in fs.listStatus(at(self.path))]
        return max([0, *(int(m[1]) for m in (re.fullmatch(r"state-(\d+)\.json", n) for n in names) if m)])

    def _state(self) -> dict:
        number = self._latest()
        if not number:
            return dict(EMPTY)
        return EMPTY | json.loads("\n".join(r["value"] for r in self.spark.read.text(f"{self.path}/state-{number}.json").collect()))

    def _publish(self, state: dict) -> None:
        """The new state becomes visible by one rename to a name that did not exist; the states long before it go."""
        fs, at = self._fs()
        number = self._latest() + 1
        fresh = at(f"{self.path}/state-{number}.json.new")
        out = fs.create(fresh, True)
        out.write(bytearray(json.dumps(state).encode()))
        out.close()
        if not fs.rename(fresh, at(f"{self.path}/state-{number}.json")):
            raise RuntimeError(f"state {number} of {self.path} was published by another writer")
        fs.delete(at(f"{self.path}/state-{number - 8}.json"), False)

    def write_base(self, chain: Chain) -> None:
        number = self._state()["base"] + 1
        path = f"{self.path}/base-{number}"
        write_segmented(chain.nodes.select("id", "vp", "pk", "seg"), path, self.buckets)
        for length, prefixes in enumerate(chain.hot):
            prefixes.select("prefix").write.mode("overwrite").parquet(f"{self.path}/hot-{number}-{length}")
        ends = self.spark.read.parquet(path).groupBy("bucket").agg(F.min("pk").alias("lo"), F.max("pk").alias("hi"))
        ranges = sorted([r["bucket"], r["lo"], r["hi"]] for r in ends.collect())  # as many as buckets
        self._publish({"base": number, "runs": [], "p": chain.p, "r": chain.r, "hot": len(chain.hot), "ranges": ranges})

    def keyed(self, desc: DataFrame) -> DataFrame:
        """``id, vp, pk, seg`` of arriving rows, by the segments of the stored chain."""
        state = self._state()
        return deepened(keyed(desc, state["p"], state["r"]), self._hot(state))

    def _hot(self, state: dict) -> list[DataFrame]:
        return [self.spark.read.parquet(f"{self.path}/hot-{state['base']}-{i}") for i in range(state["hot"])]

    def commit(self, step: int, rows: DataFrame) -> None:
        """Append the new ones of a step's keyed rows (``id, vp, pk, seg``) as a sorted run; the same step again replaces it."""
        state = self._state()
        others = [s for s in state["runs"] if s != step]
        new = arriving(rows, self._touched(state, others, rows))
        new.select("id", "vp", "pk", "seg").repartition("seg").sortWithinPartitions("seg", "vp", "id").write.mode("overwrite").parquet(f"{self.path}/run-{state['base']}-{step}")
        self._publish(state | {"runs": sorted({*others, step})})

    def steps(self) -> list[int]:
        return self._state()["runs"]

    def _read(self, state: dict, runs: list[int], buckets: list[int] | None = None) -> DataFrame:
        base = self.spark.read.parquet(f"{self.path}/base-{state['base']}")
        found = (base if buckets is None else base.where(F.col("bucket").isin(buckets))).select("id", "vp", "pk", "seg")
        for s in runs:
            found = found.unionByName(self.spark.read.parquet(f"{self.path}/run-{state['base']}-{s}"))
        return found

    def _touched(self, state: dict, runs: list[int], keys: DataFrame) -> DataFrame:
        """Rows of the segments named by ``keys (pk, seg)``; of the base only the buckets whose range of first components has a key."""
        wanted = keys.select("pk", "seg").distinct()
        ranges = [F.when(F.col("pk").between(lo, hi), F.lit(b)) for b, lo, hi in state["ranges"]]
        hit = wanted.select(F.explode(F.array_compact(F.array(*ranges))).alias("b")).distinct().collect() if ranges else []  # as many as buckets
        return self._read(state, runs, sorted(r["b"] for r in hit)).join(wanted.select("seg").distinct(), "seg", "left_semi")

    def rows(self, version: int | None = None) -> DataFrame:
        state = self._state()
        return self._read(state, [s for s in state["runs"] if version is None or s <= version])

    def segments(self, keys: DataFrame, version: int | None = None) -> DataFrame:
        """Rows of the segments named by ``keys (pk, seg)``."""
        state = self._state()
        return self._touched(state, [s for s in state["runs"] if version is None or s <= version], keys)

    def segment(self, prefix: list[int], version: int | None = None) -> DataFrame:
        """Rows of one segment; the first component is filtered at the scan."""
        return self.rows(version).where((F.col("pk") == prefix[0]) & (F.col("seg") == F.array(*[F.lit(int(x)) for x in prefix])))

    def chain(self, version: int | None = None) -> Chain:
        state = self._state()
        nodes = ranked(self.rows(version))
        return Chain(nodes, directory(nodes), state["p"], state["r"], tuple(self._hot(state)))

    def compact(self) -> None:
        self.write_base(self.chain())
