"""User-defined functions: vectorised distance, a vector aggregate, and a table function for schedules."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType


@F.arrow_udf(LongType())
def vector_distance(a: pa.Array, b: pa.Array) -> pa.Array:
    """Squared Euclid of two columns of equally long vectors, a batch at a time."""
    x, y = (np.asarray(v.flatten()).reshape(len(v), -1).astype(np.int64) for v in (a, b))
    return pa.array(((x - y) ** 2).sum(axis=1))


def vector_rearrange(p: list[int]):
    """A vectorised function that puts the components of a vector in the order ``p``."""
    order = list(p)

    @F.arrow_udf(ArrayType(IntegerType()))
    def rearranged(v: pa.Array) -> pa.Array:
        x = np.asarray(v.flatten()).reshape(len(v), -1)[:, order] if len(v) else np.zeros((0, len(order)), dtype=np.int32)
        return pa.ListArray.from_arrays(pa.array(np.arange(len(v) + 1) * len(order), pa.int32()), pa.array(x.reshape(-1).astype(np.int32)))

    return rearranged


def vector_range(df: DataFrame, column: str) -> DataFrame:
    """One row ``lo, hi``: least and largest of each component. Each task returns one row, so little is shuffled."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo = hi = None
        for batch in batches:
            v = batch.column(0)
            if not len(v):
                continue
            x = np.asarray(v.flatten()).reshape(len(v), -1)
            lo = x.min(axis=0) if lo is None else np.minimum(lo, x.min(axis=0))
            hi = x.max(axis=0) if hi is None else np.maximum(hi, x.max(axis=0))
        if lo is not None:
            yield pa.RecordBatch.from_arrays([pa.array([lo.tolist()], pa.list_(pa.int32())), pa.array([hi.tolist()], pa.list_(pa.int32()))], names=["lo", "hi"])

    parts = df.select(column).mapInArrow(local, "lo array<int>, hi array<int>")
    each = parts.select(F.posexplode(F.arrays_zip("lo", "hi")).alias("d", "z")).groupBy("d").agg(F.min("z.lo").alias("lo"), F.max("z.hi").alias("hi"))
    whole = each.agg(F.array_sort(F.collect_list(F.struct("d", "lo", "hi"))).alias("a"))
    return whole.select(F.col("a.lo").alias("lo"), F.col("a.hi").alias("hi"))


def schedule_function() -> type:
    """The handler of ``cardex_schedule``; a local class, so it travels to the workers by value."""
    import numpy as np

    class Schedule:
        """Seconds and arrivals of a storm of ``size`` rows in ``frame`` seconds."""

        def eval(self, shape: str, frame: int, size: int):
            t = np.arange(frame, dtype=np.float64)
            if shape == "log":
                w = np.log(t + 2.0)
            elif shape == "exp":
                w = np.exp(-4.0 * (t + 0.5) / frame)
            elif shape == "normal":
                w = np.exp(-(((t + 0.5) / frame - 0.5) ** 2) / (2 * 0.095**2))
            elif shape == "random":
                w = 0.4 + 1.2 * (((t.astype(np.int64) + 1) * 2654435761) % 1000003) / 1000003.0
            else:
                raise ValueError(f"no shape {shape}")
            upto = np.floor(np.round(size * np.cumsum(w) / w.sum(), 6)).astype(np.int64)
            upto[-1] = size
            for sec, n in enumerate(np.diff(upto, prepend=0).tolist()):
                yield sec, n

    return Schedule


def walk_function() -> type:
    """The handler of ``cardex_walk``; a local class, so it travels to the workers by value."""

    class Walk:
        """The places of the ``w`` neighbours before and the ``w`` after a place, with their distance in steps."""

        def eval(self, place: int, w: int):
            for step in range(-w, w + 1):
                if step and place + step >= 0:
                    yield place + step, step

    return Walk


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL: ``cardex_distance`` and the table functions ``cardex_schedule`` and ``cardex_walk``."""
    spark.udf.register("cardex_distance", vector_distance)
    spark.udtf.register("cardex_walk", F.udtf(walk_function(), returnType="pos bigint, step int"))
    spark.udtf.register("cardex_schedule", F.udtf(schedule_function(), returnType="sec int, n bigint"))
