"""Reading and writing descriptor tables in the formats Spark ships, and options of a message-queue source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def round_trip(df: DataFrame, fmt: str, path: str, **options: str) -> DataFrame:
    """Write ``df`` and read it back with its own schema, never an inferred one."""
    df.write.format(fmt).options(**options).mode("overwrite").save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


def write_segmented(nodes: DataFrame, path: str, buckets: int) -> None:
    """Chain nodes clustered by ranges of their segment and sorted inside, partitioned by range number."""
    ranged = nodes.withColumn("bucket", F.ntile(buckets).over(_by_segment())) if buckets == 1 else nodes.repartitionByRange(buckets, "seg").withColumn("bucket", F.spark_partition_id())
    ranged.sortWithinPartitions("bucket", "seg", "vp", "id").write.partitionBy("bucket").mode("overwrite").parquet(path)


def _by_segment():
    from pyspark.sql import Window

    return Window.orderBy("seg")


def file_stream(spark: SparkSession, path: str, schema: StructType, files: int = 1) -> DataFrame:
    """A stream that takes ``files`` parquet files in each step, in the order of their time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def rate_stream(spark: SparkSession, rows: int = 100) -> DataFrame:
    """Spark's deterministic load source, ``rows`` for each micro-batch."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).load()


def queue_stream(spark: SparkSession, servers: str, topic: str, **options: str) -> DataFrame:
    """A message-queue topic of descriptors; needs Spark's Kafka connector on the class path."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).options(**options).load()
