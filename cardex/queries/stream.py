"""Queries that run a stream to its end and return what it wrote; their statements are the batch twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scratch import folder
from ..operators import storm
from ..operators.store import Store
from ..sources import files, storm_source
from ..sources.descriptors import table
from ..streaming import ingest as stream_ingest_ops
from ..streaming import windows
from . import sqltext as S
from .method import On
from .registry import query

FILES = 4


def in_files(rows: DataFrame, slices: list) -> str:
    """Rows cut by conditions into files written one after another, so that a stream takes them in this order."""
    path = folder(rows.sparkSession, "stream")
    for condition in slices:
        rows.where(condition).coalesce(1).write.mode("append").parquet(path)
    return path


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.col("ts").cast("timestamp").alias("at"), "user_id", "event_type", "value")


def replay(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    """Events as a stream in the order of time; with ``late`` every seventh row comes in the last file."""
    e = events(spark, sf_dir)
    n = e.count()
    part = F.floor(F.col("event_id") * FILES / n)
    held = F.col("event_id") % 7 == 0 if late else F.lit(False)
    path = in_files(e, [((part == i) & ~held) | (F.lit(i == FILES - 1) & held) for i in range(FILES)])
    return files.file_stream(spark, path, e.schema)


def ended(stream: DataFrame, mode: str) -> DataFrame:
    """Run to the end of the input; what was written, from files: a batch each, of which in ``complete`` mode the last is the whole."""
    spark = stream.sparkSession
    path, numbers = folder(spark, "out"), []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")  # a batch run twice is written once
        numbers.append(number)

    run = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", folder(spark, "checkpoint")).trigger(availableNow=True).start()
    run.awaitTermination()
    if not numbers:
        return spark.createDataFrame([], stream.schema)
    kept = numbers[-1:] if mode == "complete" else sorted(set(numbers))
    return spark.read.schema(stream.schema).parquet(*[f"{path}/{number}" for number in kept])


def day(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


TUMBLING = "SELECT event_type, strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events"


@query("stream_tumbling", f"{TUMBLING} GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return ended(windows.tumbling(replay(spark, sf_dir)), "complete").select("event_type", day("start").alias("start"), "n")


@query("stream_sliding", "SELECT event_type, strftime(date_trunc('day', ts) - to_days(k), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (SELECT unnest([0, 1])::INTEGER AS k) GROUP BY 1, 2")
def stream_sliding(spark, sf_dir):
    return ended(windows.tumbling(replay(spark, sf_dir), "2 days", "1 day"), "complete").select("event_type", day("start").alias("start"), "n")


SESSION_SQL = """WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOURS THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
b AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS start_us, count(*) AS n FROM b GROUP BY user_id, s"""


@query("stream_session", SESSION_SQL)
def stream_session(spark, sf_dir):
    return ended(windows.sessions(replay(spark, sf_dir)), "complete").select("user_id", F.unix_micros("start").alias("start_us"), "n")


@query("stream_watermark", f"{TUMBLING} WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def stream_watermark(spark, sf_dir):
    return ended(windows.closed_windows(replay(spark, sf_dir)), "append").select("event_type", day("start").alias("start"), "n")


LATE_SQL = f"""WITH e AS (SELECT *, CASE WHEN event_id % 7 = 0 THEN {FILES - 1} ELSE CAST(floor(event_id * {FILES} / CAST((SELECT count(*) FROM events) AS DOUBLE)) AS INTEGER) END AS batch FROM events),
m AS (SELECT b.batch, max(e.ts) AS latest FROM (SELECT DISTINCT batch FROM e) b LEFT JOIN e ON e.batch < b.batch GROUP BY b.batch)
SELECT e.batch, count(*) AS n_rows, count(*) FILTER (WHERE ts < latest - INTERVAL 2 DAYS) AS n_late FROM e JOIN m USING (batch) GROUP BY e.batch"""


@query("stream_late", LATE_SQL)
def stream_late(spark, sf_dir):
    late = windows.LateCount(2 * 86400)
    run = replay(spark, sf_dir, late=True).writeStream.foreachBatch(late).option("checkpointLocation", folder(spark, "checkpoint")).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.createDataFrame(sorted(late.rows.values()), "batch int, n_rows long, n_late long")


STATE_SQL = """WITH h AS (SELECT event_type, CAST(floor(epoch(ts) / 3600) AS BIGINT) AS hour, count(*) AS n FROM events GROUP BY 1, 2), s AS (SELECT event_type, avg(n) AS m, stddev_pop(n) AS d FROM h GROUP BY 1)
SELECT event_type, CAST(sum(n) AS BIGINT) AS n, arg_max(hour, (n, -hour)) AS peak_hour, count(*) FILTER (WHERE n > m + 2 * d) AS n_bursts FROM h JOIN s USING (event_type) GROUP BY 1"""


@query("stream_storm_state", STATE_SQL)
def stream_storm_state(spark, sf_dir):
    out = ended(windows.bursts(replay(spark, sf_dir)), "update")
    last = F.max_by(F.struct("n", "peak_hour", "n_bursts"), "n")
    return out.groupBy("event_type").agg(last.alias("x")).select("event_type", "x.n", "x.peak_hour", "x.n_bursts")


@query("stream_static_join", "SELECT event_id, vec_id FROM events JOIN embeddings ON vec_id = event_id % (SELECT count(*) FROM embeddings)")
def stream_static_join(spark, sf_dir):
    vectors = table(spark, sf_dir, "embeddings").select("vec_id")
    n = vectors.count()
    met = replay(spark, sf_dir).withColumn("vec_id", F.col("event_id") % n).join(vectors, "vec_id")
    return ended(met.select("event_id", "vec_id"), "append")


@query("stream_stream_join", "SELECT p.event_id AS purchase, v.event_id AS view FROM events p JOIN events v ON p.user_id = v.user_id AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 1 HOUR WHERE p.event_type = 'purchase' AND v.event_type = 'view'")
def stream_stream_join(spark, sf_dir):
    return ended(windows.purchases_after_views(replay(spark, sf_dir), replay(spark, sf_dir)), "append")


@query("stream_dedup", "SELECT DISTINCT user_id FROM events")
def stream_dedup(spark, sf_dir):
    return ended(windows.first_of_user(replay(spark, sf_dir)), "append").select("user_id")


@query("stream_ingest", f"{S.chained('E64')} SELECT id, pos, prev_id, next_id FROM c")
def stream_ingest(spark, sf_dir):
    """The storm replayed as files, one a step; the stored chain at its end."""
    on = On(spark, sf_dir, "E64")
    store = Store(spark, folder(spark, "store"))
    store.write_base(on.stored)
    steps = storm.assign_steps(on.storm, storm.schedule(spark, "normal", 60, on.storm), 20).select("id", "v", "step")
    path = in_files(steps, [F.col("step") == i for i in range(3)])
    source = files.file_stream(spark, path, steps.schema).select("id", "v")
    stream_ingest_ops.run(source, store, folder(spark, "checkpoint")).awaitTermination()
    return store.chain().links()


@query("storm_source", f"{S.stepped('ORD5', 'normal', 60)} SELECT sec, count(*) AS n, min(id) AS first, max(id) AS last FROM st GROUP BY sec")
def storm_rows(spark, sf_dir):
    """The source's arrivals are the orders of the storm, by rank."""
    storm_source.register(spark)
    orders = storm.ranked_by_id(table(spark, sf_dir, "orders").where("o_orderkey % 5 = 4").select(F.col("o_orderkey").alias("id")))
    rows = spark.read.format("cardex_storm").option("shape", "normal").option("frame", "60").option("size", str(orders.count())).load()
    met = rows.join(orders.hint("merge"), rows["rank"] == orders["k"])
    return met.groupBy("sec").agg(F.count("*").alias("n"), F.min("id").alias("first"), F.max("id").alias("last"))
