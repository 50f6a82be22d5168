"""Streams: the storm source ticking by second, replays of a batch, the load source, and the missing connector."""

import pytest
from pyspark.sql import functions as F

from cardex.functions.scratch import folder
from cardex.operators.store import Store
from cardex.queries.method import On
from cardex.queries.stream import ended, in_files
from cardex.sources import files, storm_source
from cardex.streaming import ingest as stream_ingest

SF = "/root/testdata/sf0.001"


def test_storm_source_ticks(spark):
    storm_source.register(spark)
    stream = spark.readStream.format("cardex_storm").option("shape", "log").option("frame", "5").option("size", "40").load()
    run = stream.writeStream.format("memory").queryName("ticks").option("checkpointLocation", folder(spark, "ticks")).start()
    try:
        run.processAllAvailable()
    finally:
        run.stop()
    assert sorted(r["rank"] for r in spark.table("ticks").collect()) == list(range(40))
    assert spark.table("ticks").select("sec").distinct().count() == 5


def test_ingest_stream_resumes_and_compacts(spark):
    on = On(spark, SF, "PAG5")
    store, checkpoint = Store(spark, folder(spark, "store"), buckets=2), folder(spark, "checkpoint")
    store.write_base(on.stored)
    path = in_files(on.storm, [F.col("id") % 10 == 4])
    read = lambda: files.file_stream(spark, path, on.storm.schema)
    stream_ingest.run(read(), store, checkpoint, compact_every=2).awaitTermination()
    on.storm.where("id % 10 = 9").coalesce(1).write.mode("append").parquet(path)
    on.storm.where("id % 10 = 4").coalesce(1).write.mode("append").parquet(path)  # sent again
    stream_ingest.run(read(), store, checkpoint, compact_every=2).awaitTermination()
    links = lambda c: sorted((r.id, r.pos) for r in c.links().collect())
    assert links(store.chain()) == links(on.chain)


def test_load_source(spark):
    stream = files.rate_stream(spark, 10)
    assert stream.isStreaming and set(stream.columns) == {"timestamp", "value"}


def test_queue_needs_its_connector(spark):
    with pytest.raises(Exception, match="(?i)kafka"):
        files.queue_stream(spark, "nowhere:9092", "vectors")


def test_round_trips_keep_values(spark):
    rows = spark.createDataFrame([(1, [1, -2]), (2, None), (3, [])], "id long, v array<int>")
    for fmt in ("parquet", "orc", "json"):
        assert sorted(map(str, files.round_trip(rows, fmt, folder(spark, fmt)).collect())) == sorted(map(str, rows.collect()))


@pytest.mark.parametrize("mode", ["append", "complete"])
def test_ended_stream_is_in_files(spark, mode):
    """Nothing is gathered on the driver; a complete result is that of the last batch, an appended one that of all."""
    rows = spark.range(40).selectExpr("id", "id % 3 AS k")
    path = in_files(rows, [F.col("id") % 4 == i for i in range(4)])
    stream = files.file_stream(spark, path, rows.schema)
    got = ended(stream.groupBy("k").count() if mode == "complete" else stream, mode)
    assert all(f.startswith("file:") for f in got.inputFiles()) and got.inputFiles()
    want = rows.groupBy("k").count() if mode == "complete" else rows
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
