"""A data source of arrivals that follow a storm's schedule, for batch and stream reads.

``spark.read.format("cardex_storm").option("shape", "normal").option("frame", "60").option("size", "3000")`` returns one row for each
arrival (``sec``, ``rank``); as a stream, every micro-batch is one second of the frame.
"""

from __future__ import annotations

from pyspark.sql import SparkSession


def storm_source() -> type:
    """The source's class; local, so that it travels to the workers by value."""
    import math

    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

    def upto(options) -> list[int]:
        shape, frame, size = options.get("shape", "normal"), int(options.get("frame", "60")), int(options.get("size", "1000"))
        weight = {
            "log": lambda t: math.log(t + 2.0),
            "random": lambda t: 0.4 + 1.2 * (((t + 1) * 2654435761) % 1000003) / 1000003.0,
            "exp": lambda t: math.exp(-4.0 * (t + 0.5) / frame),
            "normal": lambda t: math.exp(-(((t + 0.5) / frame - 0.5) ** 2) / (2 * 0.095**2)),
        }[shape]
        total, running, out = sum(weight(t) for t in range(frame)), 0.0, [0]
        for t in range(frame):
            running += weight(t)
            out.append(size if t == frame - 1 else math.floor(round(size * running / total, 6)))
        return out

    class Second(InputPartition):
        def __init__(self, sec: int, lo: int, hi: int):
            self.sec, self.lo, self.hi = sec, lo, hi

    class Whole(DataSourceReader):
        def __init__(self, options):
            self.ends = upto(options)

        def partitions(self):
            ends = self.ends
            return [Second(s, ends[s], ends[s + 1]) for s in range(len(ends) - 1) if ends[s + 1] > ends[s]]

        def read(self, partition):
            for k in range(partition.lo, partition.hi):
                yield partition.sec, k

    class Ticking(SimpleDataSourceStreamReader):
        def __init__(self, options):
            self.ends = upto(options)

        def initialOffset(self):
            return {"sec": 0}

        def read(self, start):
            s = start["sec"]
            if s >= len(self.ends) - 1:
                return iter([]), start
            return iter([(s, k) for k in range(self.ends[s], self.ends[s + 1])]), {"sec": s + 1}

        def readBetweenOffsets(self, start, end):
            return iter([(s, k) for s in range(start["sec"], end["sec"]) for k in range(self.ends[s], self.ends[s + 1])])

        def commit(self, end):
            pass

    class Storm(DataSource):
        @classmethod
        def name(cls):
            return "cardex_storm"

        def schema(self):
            return "sec int, rank bigint"

        def reader(self, schema):
            return Whole(self.options)

        def simpleStreamReader(self, schema):
            return Ticking(self.options)

    return Storm


def register(spark: SparkSession) -> None:
    spark.dataSource.register(storm_source())
