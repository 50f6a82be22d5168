"""Queries for the operators around the methods: scans, formats, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.scratch import folder
from ..functions.user import register, vector_distance, vector_range, vector_rearrange
from ..operators import chain as chains
from ..operators import ingest, search, storm
from ..operators.joins import as_of, interval_join, salted_join
from ..operators.baselines import QUERY_BLOCK
from ..operators.chain import small
from ..operators.store import Store
from ..sources import files
from ..sources.descriptors import days, table
from . import sqltext as S
from .method import On, text
from .registry import query

CENTS = lambda c: F.round(F.col(c) * 100).cast("long")


@query("scan_parquet", "SELECT label, count(*) AS n, min(vec_id) AS first, max(vec_id) AS last FROM embeddings GROUP BY label")
def scan_parquet(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").groupBy("label").agg(F.count("*").alias("n"), F.min("vec_id").alias("first"), F.max("vec_id").alias("last"))


for _fmt, _t in (("json", "part"), ("csv", "nation"), ("orc", "supplier")):

    @query(f"roundtrip_{_fmt}", f"SELECT * FROM {_t}")
    def roundtrip(spark, sf_dir, fmt=_fmt, t=_t):
        return files.round_trip(table(spark, sf_dir, t), fmt, folder(spark, fmt), **({"header": "true"} if fmt == "csv" else {}))


@query("roundtrip_text", "SELECT n_name AS value FROM nation")
def roundtrip_text(spark, sf_dir):
    """One column of text, a line each; values with a line break do not fit this format."""
    return files.round_trip(table(spark, sf_dir, "nation").select(F.col("n_name").alias("value")), "text", folder(spark, "text"))


@query("store_roundtrip", f"{S.keyed('ORD5')} SELECT pk, count(*) AS n FROM r WHERE id % 5 <> 4 GROUP BY pk")
def store_roundtrip(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    store = Store(spark, folder(spark, "store"))
    store.write_base(on.stored)
    return store.rows().groupBy("pk").agg(F.count("*").alias("n"))


@query("store_versions", f"{S.chained('PAG5', '(id % 5 <> 4 OR id % 10 = 4)')} SELECT id, pos FROM c")
def store_versions(spark, sf_dir):
    """A version before the last run, after a replayed one."""
    on = On(spark, sf_dir, "PAG5")
    store = Store(spark, folder(spark, "store"))
    store.write_base(on.stored)
    for step, rest in ((0, 4), (0, 4), (1, 9)):
        store.commit(step, chains.keyed(on.storm.where(F.col("id") % 10 == rest), on.p))
    return store.chain(version=0).links().select("id", "pos")


ORD_COLUMNS = "CAST(o_custkey % 256 AS INTEGER) AS cust, CAST(floor(o_totalprice / 1000) AS INTEGER) AS price, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) AS priority, CAST(ascii(o_orderstatus) AS INTEGER) AS status"


@query("project_descriptors", f"SELECT o_orderkey, {ORD_COLUMNS} FROM orders")
def project_descriptors(spark, sf_dir):
    parts = [(F.col("o_custkey") % 256).cast("int").alias("cust"), F.floor(F.col("o_totalprice") / 1000).cast("int").alias("price"), days("o_orderdate").alias("day"), F.substring("o_orderpriority", 1, 1).cast("int").alias("priority"), F.ascii("o_orderstatus").alias("status")]
    return table(spark, sf_dir, "orders").select("o_orderkey", *parts)


@query("filter_predicates", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_shipdate >= TIMESTAMP '1996-01-01' AND l_discount IN (0.02, 0.05) AND l_linestatus IS NOT DISTINCT FROM 'O' GROUP BY 1")
def filter_predicates(spark, sf_dir):
    c = F.col
    rows = table(spark, sf_dir, "lineitem").where(c("l_quantity").between(10, 20) & (c("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & c("l_discount").isin(0.02, 0.05) & c("l_linestatus").eqNullSafe("O"))
    return rows.groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("join_broadcast", f"{S.chained('ORD5')} SELECT id, pos FROM c")
def join_broadcast(spark, sf_dir):
    return On(spark, sf_dir, "ORD5").chain.positions().select("id", "pos")


for _hint, _name in (("shuffle_hash", "join_shuffle_hash"), ("merge", "join_sort_merge")):

    @query(_name, "SELECT o_orderkey, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
    def join_hinted(spark, sf_dir, hint=_hint):
        o, li = table(spark, sf_dir, "orders").select("o_orderkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", CENTS("l_extendedprice").alias("c"))
        return o.hint(hint).join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"), F.sum("c").alias("cents"))


@query("join_theta", f"{S.keyed('DOC27')}, b AS (SELECT DISTINCT pk FROM r WHERE id % 5 <> 4), s AS (SELECT DISTINCT pk FROM r WHERE id % 5 = 4 AND pk NOT IN (SELECT pk FROM b)) SELECT s.pk, max(b.pk) AS below FROM s LEFT JOIN b ON b.pk < s.pk GROUP BY s.pk")
def join_theta(spark, sf_dir):
    """The nearest smaller stored key of each unseen one: sorted once, not compared pairwise."""
    on = On(spark, sf_dir, "DOC27")
    fresh = ingest.unseen(on.stored, ingest.key_step(on.storm, on.p)).select("pk").distinct()
    stored = on.stored.directory.select(F.col("seg")[0].alias("pk"))
    return as_of(fresh, stored.withColumn("below", F.col("pk")), by=[], on="pk", take=["below"]).select("pk", "below")


@query("join_range", f"{S.chained('E64')}, q AS (SELECT * FROM c WHERE id % 100 = 0) SELECT q.id AS qid, c.id FROM q JOIN c ON abs(c.pos - q.pos) <= 5 AND c.id <> q.id")
def join_range(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return search.candidates(on.kept, search.locate(on.kept, on.asked()), 5).select("qid", "id")


def _events(spark, sf_dir, kind=None) -> DataFrame:
    e = table(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp"))
    return e if kind is None else e.where(F.col("event_type") == kind)


@query("join_asof", "SELECT p.event_id, (SELECT arg_max(v.event_id, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS view_id FROM events p WHERE p.event_type = 'purchase'")
def join_asof(spark, sf_dir):
    views = _events(spark, sf_dir, "view").select("user_id", "at", F.col("event_id").alias("view_id"))
    return as_of(_events(spark, sf_dir, "purchase"), views, by=["user_id"], on="at", take=["view_id"]).select("event_id", "view_id")


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type < b.event_type AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def join_interval(spark, sf_dir):
    e = _events(spark, sf_dir).select("event_id", "user_id", "event_type", F.unix_micros("at").alias("us"))
    met = interval_join(e, e, by=["user_id"], on="us", width=3_600_000_000)
    return met.where("l.event_type < r.event_type").select(F.col("l.event_id").alias("a"), F.col("r.event_id").alias("b"))


def _sides(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    return chains.keyed(on.base, on.p).select("id", "pk"), chains.keyed(on.storm, on.p).select("id", "pk")


B_S = f"{S.keyed('ORD5')}, b AS (SELECT id, pk FROM r WHERE id % 5 <> 4), s AS (SELECT id, pk FROM r WHERE id % 5 = 4)"


@query("join_semi", f"{B_S} SELECT id, pk FROM b WHERE pk IN (SELECT pk FROM s)")
def join_semi(spark, sf_dir):
    base, arriving = _sides(spark, sf_dir)
    return base.join(arriving.select("pk"), "pk", "left_semi").select("id", "pk")


@query("join_anti", f"{B_S} SELECT id, pk FROM s WHERE pk NOT IN (SELECT pk FROM b)")
def join_anti(spark, sf_dir):
    base, arriving = _sides(spark, sf_dir)
    return arriving.join(base.select("pk"), "pk", "left_anti").select("id", "pk")


@query("join_outer", f"{B_S}, x AS (SELECT pk, count(*) AS n_base FROM b GROUP BY pk), y AS (SELECT pk, count(*) AS n_storm FROM s GROUP BY pk) SELECT pk, n_base, n_storm FROM x LEFT JOIN y USING (pk)")
def join_outer(spark, sf_dir):
    base, arriving = _sides(spark, sf_dir)
    return base.groupBy("pk").agg(F.count("*").alias("n_base")).join(arriving.groupBy("pk").agg(F.count("*").alias("n_storm")), "pk", "left")


@query("join_full", f"{B_S}, x AS (SELECT pk, count(*) AS n_base FROM b GROUP BY pk), y AS (SELECT pk, count(*) AS n_storm FROM s GROUP BY pk) SELECT pk, n_base, n_storm FROM x FULL JOIN y USING (pk)")
def join_full(spark, sf_dir):
    base, arriving = _sides(spark, sf_dir)
    return base.groupBy("pk").agg(F.count("*").alias("n_base")).join(arriving.groupBy("pk").agg(F.count("*").alias("n_storm")), "pk", "full")


@query("join_star", "SELECT r_name, CAST(year(o_orderdate) AS INTEGER) AS year, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_star(spark, sf_dir):
    t = lambda n: table(spark, sf_dir, n)
    people = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "r_name")
    rows = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(people, F.col("o_custkey") == F.col("c_custkey"))
    return rows.groupBy("r_name", F.year("o_orderdate").alias("year")).agg(F.count("*").alias("n"), F.sum(CENTS("l_extendedprice")).alias("cents"))


@query("join_salted", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_salted(spark, sf_dir):
    left = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("k"), "l_orderkey", "l_linenumber")
    right = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), "p_brand")
    return salted_join(left, right, "k", 8, F.xxhash64("l_orderkey", "l_linenumber")).groupBy("p_brand").agg(F.count("*").alias("n"))


# ---- aggregates


@query("agg_hash", f"{S.keyed('LIN6')} SELECT pk, count(*) AS n FROM r GROUP BY pk")
def agg_hash(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    return chains.keyed(on.desc, on.p).groupBy("pk").agg(F.count("*").alias("n"))


@query("agg_collect", "SELECT conv_id, string_agg(role || ':' || length(text), '|' ORDER BY turn, role, length(text)) AS turns FROM conversations GROUP BY conv_id")
def agg_collect(spark, sf_dir):
    item = F.struct("turn", "role", F.length("text").alias("n"))
    got = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(item)).alias("a"))
    return got.select("conv_id", F.array_join(F.transform("a", lambda x: F.concat(x["role"], F.lit(":"), x["n"].cast("string"))), "|").alias("turns"))


@query("agg_max_by", "SELECT o_custkey, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS latest FROM orders GROUP BY 1")
def agg_max_by(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest"))


@query("agg_distinct", f"WITH d AS ({S.SETS['LIN6']}) SELECT " + ", ".join(f"count(DISTINCT v[{i + 1}]) AS d{i}" for i in range(6)) + " FROM d")
def agg_distinct(spark, sf_dir):
    return On(spark, sf_dir, "LIN6").desc.agg(*[F.count_distinct(F.col("v")[i]).alias(f"d{i}") for i in range(6)])


@query("agg_rollup", "SELECT lang, source, CAST(grouping_id(lang, source) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup(spark, sf_dir):
    return table(spark, sf_dir, "documents").rollup("lang", "source").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


@query("agg_cube", "SELECT doc_id % 5 = 4 AS storm, lang, CAST(grouping_id(doc_id % 5 = 4, lang) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY CUBE (doc_id % 5 = 4, lang)")
def agg_cube(spark, sf_dir):
    return table(spark, sf_dir, "documents").select((F.col("doc_id") % 5 == 4).alias("storm"), "lang").cube("storm", "lang").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


GRID = "(SELECT 'log' AS shape, 60 AS frame, n FROM ({a}) UNION ALL SELECT 'normal', 120, n FROM ({b}))".format(a=S.schedule("log", 60, S.ORDER_STORM), b=S.schedule("normal", 120, S.ORDER_STORM))


def _order_storm(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "orders").where("o_orderkey % 5 = 4")


def _two_plans(spark, sf_dir) -> DataFrame:
    one = lambda s, f: storm.schedule(spark, s, f, _order_storm(spark, sf_dir)).select(F.lit(s).alias("shape"), F.lit(f).alias("frame"), "n")
    return one("log", 60).unionByName(one("normal", 120))


@query("agg_grouping_sets", f"SELECT shape, frame, CAST(grouping_id(shape, frame) AS BIGINT) AS g, CAST(sum(n) AS BIGINT) AS n FROM {GRID} GROUP BY GROUPING SETS ((shape), (frame), ())")
def agg_grouping_sets(spark, sf_dir):
    return _two_plans(spark, sf_dir).groupingSets([["shape"], ["frame"], []], "shape", "frame").agg(F.grouping_id().alias("g"), F.sum("n").alias("n"))


def _peaks(spark, sf_dir) -> DataFrame:
    cells = [storm.schedule(spark, s, f, _order_storm(spark, sf_dir)).agg(F.max("n").alias("peak")).select(F.lit(f).alias("frame"), F.lit(s).alias("shape"), "peak") for s in storm.SHAPES for f in (60, 300)]
    return ingest.union_of(*cells)


PEAKS_SQL = " UNION ALL ".join(f"(SELECT {f} AS frame, '{s}' AS shape, max(n) AS peak FROM ({S.schedule(s, f, S.ORDER_STORM)}))" for s in storm.SHAPES for f in (60, 300))


@query("table1_pivot", f"SELECT frame, " + ", ".join(f"max(peak) FILTER (WHERE shape = '{s}') AS {s}_peak" for s in storm.SHAPES) + f" FROM ({PEAKS_SQL}) GROUP BY frame")
def table1_pivot(spark, sf_dir):
    wide = _peaks(spark, sf_dir).groupBy("frame").pivot("shape", list(storm.SHAPES)).agg(F.max("peak"))
    return wide.select("frame", *[F.col(s).alias(f"{s}_peak") for s in storm.SHAPES])


@query("agg_unpivot", PEAKS_SQL)
def agg_unpivot(spark, sf_dir):
    wide = _peaks(spark, sf_dir).groupBy("frame").pivot("shape", list(storm.SHAPES)).agg(F.max("peak"))
    return wide.unpivot(["frame"], list(storm.SHAPES), "shape", "peak")


@query("agg_stats", "SELECT event_type, round(avg(value), 5) AS mean, round(stddev_samp(value), 5) AS sd, round(var_pop(value), 4) AS var, round(median(value), 5) AS med, round(corr(value, hour(ts)), 5) AS r FROM events GROUP BY 1")
def agg_stats(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy("event_type").agg(F.round(F.avg("value"), 5).alias("mean"), F.round(F.stddev_samp("value"), 5).alias("sd"), F.round(F.var_pop("value"), 4).alias("var"), F.round(F.median("value"), 5).alias("med"), F.round(F.corr("value", F.hour("ts").cast("double")), 5).alias("r"))


@query("agg_filter", "SELECT o_orderstatus, count(*) FILTER (WHERE o_orderkey % 5 <> 4) AS n_base, count(*) FILTER (WHERE o_orderkey % 5 = 4) AS n_storm FROM orders GROUP BY 1")
def agg_filter(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.count_if(F.col("o_orderkey") % 5 != 4).alias("n_base"), F.count_if(F.col("o_orderkey") % 5 == 4).alias("n_storm"))


@query("agg_sketch_ok", "SELECT true AS distinct_ok, true AS median_ok")
def agg_sketch_ok(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    got = e.agg(F.count_distinct("user_id").alias("d"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("h"), F.median("value").alias("m"), F.percentile_approx("value", 0.5, 10_000).alias("a"), F.stddev("value").alias("s"))
    return got.select((F.abs(F.col("h") - F.col("d")) <= 0.05 * F.col("d")).alias("distinct_ok"), (F.abs(F.col("a") - F.col("m")) <= 0.05 * F.col("s")).alias("median_ok"))


# ---- windows, sorting, sets

PART = "PARTITION BY p_brand ORDER BY p_retailprice, p_partkey"


@query("win_ranking", f"SELECT p_partkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice) AS rk, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice) AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS ({PART})")
def win_ranking(spark, sf_dir):
    w, v = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_retailprice")
    long = lambda c, name: c.cast("long").alias(name)
    return table(spark, sf_dir, "part").select("p_partkey", long(F.row_number().over(w), "rn"), long(F.rank().over(v), "rk"), long(F.dense_rank().over(v), "dr"), long(F.ntile(4).over(w), "nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("win_analytic", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER a AS first, last_value(o_orderkey) OVER a AS last, nth_value(o_orderkey, 2) OVER a AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), a AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_analytic(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    a = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    k = "o_orderkey"
    return table(spark, sf_dir, "orders").select(k, F.lag(k).over(w).alias("before"), F.lead(k).over(w).alias("after"), F.first(k).over(a).alias("first"), F.last(k).over(a).alias("last"), F.nth_value(k, 2).over(a).alias("second"))


HOURS_SQL = "WITH h AS (SELECT event_type, CAST(epoch(date_trunc('hour', ts)) / 3600 AS BIGINT) AS hour, count(*) AS n FROM events GROUP BY ALL)"


@query("win_frames", f"{HOURS_SQL} SELECT event_type, hour, n, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY hour) AS BIGINT) AS running, round(avg(n) OVER (PARTITION BY event_type ORDER BY hour ROWS BETWEEN 23 PRECEDING AND CURRENT ROW), 6) AS moving, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY hour RANGE BETWEEN 24 PRECEDING AND CURRENT ROW) AS BIGINT) AS day FROM h")
def win_frames(spark, sf_dir):
    hour = F.floor(F.unix_timestamp(F.date_trunc("hour", F.col("ts").cast("timestamp"))) / 3600).cast("long")
    h = table(spark, sf_dir, "events").groupBy("event_type", hour.alias("hour")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("event_type").orderBy("hour")
    return h.select("event_type", "hour", "n", F.sum("n").over(w).alias("running"), F.round(F.avg("n").over(w.rowsBetween(-23, 0)), 6).alias("moving"), F.sum("n").over(w.rangeBetween(-24, 0)).alias("day"))


@query("sort_multi", f"{S.chained('DOC27')} SELECT c.id, c.pos, CAST(row_number() OVER (ORDER BY quality DESC NULLS LAST, c.id) - 1 AS BIGINT) AS by_label FROM c LEFT JOIN labels ON doc_id = c.id")
def sort_multi(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    labelled = on.desc.select("id").join(table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), "quality"), "id", "left")
    # ranks of a few label values: counted for each, then inside each
    inside = Window.partitionBy("quality").orderBy("id")
    sizes = labelled.groupBy("quality").agg(F.count("*").alias("n"))
    before = sizes.select("quality", F.coalesce(F.sum("n").over(Window.orderBy(F.desc_nulls_last("quality")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("off")).withColumnRenamed("quality", "q")
    ranked = labelled.withColumn("rn", F.row_number().over(inside) - 1).join(F.broadcast(before), F.col("quality").eqNullSafe(F.col("q")))
    return on.chain.positions().select("id", "pos").join(ranked.select("id", (F.col("off") + F.col("rn")).cast("long").alias("by_label")), "id")


@query("topk_global", f"{S.keyed('LIN6')}, q AS (SELECT vp FROM r ORDER BY id LIMIT 1), m AS (SELECT r.id, {S.l2('q.vp', 'r.vp')} AS dist FROM r, q) SELECT id, dist FROM m ORDER BY dist, id LIMIT 25")
def topk_global(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    rows = chains.keyed(on.desc, on.p)
    one = rows.orderBy("id").limit(1).select(F.col("vp").alias("q"))
    return rows.crossJoin(F.broadcast(one)).select("id", keys.distance(F.col("q"), F.col("vp")).alias("dist")).orderBy("dist", "id").limit(25)


@query("topk_group", "SELECT p_brand, rnk, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rnk FROM part) WHERE rnk <= 3")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, sf_dir, "part").withColumn("rnk", F.row_number().over(w).cast("long")).where("rnk <= 3").select("p_brand", "rnk", "p_partkey")


BEFORE_AFTER = f"{S.chained('PAG5')}, a AS (SELECT id, prev_id, next_id FROM c), b AS (SELECT id, lag(id) OVER o AS prev_id, lead(id) OVER o AS next_id FROM r WHERE id % 5 <> 4 WINDOW o AS (ORDER BY vp, id))"


def _before_after(spark, sf_dir):
    on = On(spark, sf_dir, "PAG5")
    pick = lambda c: c.links().select("id", "prev_id", "next_id")
    return pick(on.stored), pick(ingest.ingest_step(on.stored, on.storm))


@query("set_union", f"{BEFORE_AFTER} SELECT * FROM a UNION SELECT * FROM b")
def set_union(spark, sf_dir):
    b, a = _before_after(spark, sf_dir)
    return a.union(b).distinct()


@query("set_intersect", f"{BEFORE_AFTER} SELECT * FROM a INTERSECT SELECT * FROM b")
def set_intersect(spark, sf_dir):
    b, a = _before_after(spark, sf_dir)
    return a.intersect(b)


@query("set_except", f"{BEFORE_AFTER} SELECT * FROM b EXCEPT SELECT * FROM a")
def set_except(spark, sf_dir):
    b, a = _before_after(spark, sf_dir)
    return b.exceptAll(a).distinct()


PKS = f"{S.keyed('ORD5')}, x AS (SELECT pk FROM r WHERE id % 5 <> 4), y AS (SELECT pk FROM r WHERE id % 5 = 4)"


@query("set_all_forms", f"{PKS} SELECT 'intersect' AS op, pk FROM (SELECT * FROM x INTERSECT ALL SELECT * FROM y) UNION ALL SELECT 'except', pk FROM (SELECT * FROM y EXCEPT ALL SELECT * FROM x)")
def set_all_forms(spark, sf_dir):
    x, y = (t.select("pk") for t in _sides(spark, sf_dir))
    return x.intersectAll(y).select(F.lit("intersect").alias("op"), "pk").union(y.exceptAll(x).select(F.lit("except").alias("op"), "pk"))


@query("sample_hash", "SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 10")
def sample_hash(spark, sf_dir):
    """A tenth of the rows by hash of the key: the same rows wherever and whenever it runs."""
    bucket = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 100
    return table(spark, sf_dir, "orders").where(bucket < 10).select("o_orderkey")


# ---- functions


@query("fn_string", f"SELECT doc_id AS id, CAST({S.counted('text', 'e', 'E')} AS INTEGER) AS n_e, split_part(text, ' ', 1) AS first, substr(md5(text), 1, 8) AS digest, NULL AS host FROM documents UNION ALL SELECT page_id, length(url), upper(substr(url, 1, 4)), substr(md5(url), 1, 8), regexp_extract(url, '://([^/]+)', 1) FROM pages")
def fn_string(spark, sf_dir):
    d, p = table(spark, sf_dir, "documents"), table(spark, sf_dir, "pages")
    e = (F.length("text") - F.length(F.replace(F.replace(F.col("text"), F.lit("e"), F.lit("")), F.lit("E"), F.lit("")))).cast("int")
    a = d.select(F.col("doc_id").alias("id"), e.alias("n_e"), F.split_part("text", F.lit(" "), F.lit(1)).alias("first"), F.substring(F.md5("text"), 1, 8).alias("digest"), F.lit(None).cast("string").alias("host"))
    b = p.select(F.col("page_id").alias("id"), F.length("url").alias("n_e"), F.upper(F.substring("url", 1, 4)).alias("first"), F.substring(F.md5("url"), 1, 8).alias("digest"), F.regexp_extract("url", "://([^/]+)", 1).alias("host"))
    return a.unionByName(b)


@query("fn_date", "SELECT o_orderkey AS id, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS weekday, CAST(epoch(o_orderdate) AS BIGINT) AS secs FROM orders")
def fn_date(spark, sf_dir):
    at = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), days("o_orderdate").alias("days"), F.date_format(F.date_trunc("month", at), "yyyy-MM-dd").alias("month"), F.dayofweek(at).alias("weekday"), F.unix_timestamp(at.cast("timestamp")).alias("secs"))


@query("fn_math", "SELECT o_orderkey, x, round(ln(x + 1), 6) AS ln, round(log2(x + 1.0), 6) AS lg, round(exp(-x / 100.0), 6) AS ex, round(power(x, 1.5), 4) AS pw, round(sqrt(x), 6) AS sq, CAST(x % 7 AS BIGINT) AS md, CAST(floor(x / 3.0) AS BIGINT) AS fl FROM (SELECT o_orderkey, CAST(o_custkey % 300 AS BIGINT) AS x FROM orders)")
def fn_math(spark, sf_dir):
    x = F.col("x")
    rows = table(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_custkey") % 300).alias("x"))
    return rows.select("o_orderkey", "x", F.round(F.log(x + 1), 6).alias("ln"), F.round(F.log2(x + 1.0), 6).alias("lg"), F.round(F.exp(-x / 100.0), 6).alias("ex"), F.round(F.pow(x, F.lit(1.5)), 4).alias("pw"), F.round(F.sqrt(x), 6).alias("sq"), (x % 7).alias("md"), F.floor(x / 3.0).alias("fl"))


@query("fn_array", f"{S.keyed('E64')} SELECT d.id, CAST(list_sum(v) AS BIGINT) AS total, list_min(v) AS lo, list_max(v) AS hi, CAST(len(list_filter(v, lambda x: x > 128)) AS INTEGER) AS above, array_to_string(vp[1:3], ',') AS first3, CAST(list_position(v, list_max(v)) - 1 AS INTEGER) AS argmax FROM d JOIN r ON d.id = r.id")
def fn_array(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    v = F.col("v")
    total = F.aggregate(v, F.lit(0).cast("long"), lambda t, x: t + x)
    return on.desc.select("id", total.alias("total"), F.array_min(v).alias("lo"), F.array_max(v).alias("hi"), F.size(F.filter(v, lambda x: x > 128)).alias("above"), text(F.slice(keys.rearrange("v", on.p), 1, 3)).alias("first3"), (F.array_position(v, F.array_max(v)) - 1).cast("int").alias("argmax"))


@query("fn_map", "SELECT doc_id, " + ", ".join(f"CAST({S.counted('text', c, c.upper())} AS INTEGER) AS n_{c}" for c in "aeiou") + " FROM documents")
def fn_map(spark, sf_dir):
    count = lambda c: (F.length("text") - F.length(F.replace(F.replace(F.col("text"), F.lit(c), F.lit("")), F.lit(c.upper()), F.lit("")))).cast("int")
    m = F.map_from_arrays(F.array(*[F.lit(c) for c in "aeiou"]), F.array(*[count(c) for c in "aeiou"]))
    return table(spark, sf_dir, "documents").select("doc_id", m.alias("m")).select("doc_id", *[F.col("m")[c].alias(f"n_{c}") for c in "aeiou"])


@query("fn_json", "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n, min(event_id) AS first FROM events GROUP BY 1")
def fn_json(spark, sf_dir):
    k = F.from_json("props", "k int")["k"]
    return table(spark, sf_dir, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.min("event_id").alias("first"))


@query("fn_json_pack", "SELECT event_id, event_type, round(value, 2) AS value FROM events")
def fn_json_pack(spark, sf_dir):
    packed = table(spark, sf_dir, "events").select("event_id", F.to_json(F.struct("event_type", F.round("value", 2).alias("value"))).alias("j"))
    return packed.select("event_id", F.get_json_object("j", "$.event_type").alias("event_type"), F.get_json_object("j", "$.value").cast("double").alias("value"))


@query("fn_struct", f"{S.chained('PAG5')} SELECT id, pk, pos FROM c")
def fn_struct(spark, sf_dir):
    packed = On(spark, sf_dir, "PAG5").chain.positions().select(F.struct("id", "pk", "pos").alias("node"))
    return packed.select("node.*")


@query("fn_binary", f"{S.keyed('PAG5')} SELECT id, lower(array_to_string(list_transform(vp, lambda x: printf('%08x', CAST(x AS BIGINT) + 2147483648)), '')) AS key FROM r")
def fn_binary(spark, sf_dir):
    on = On(spark, sf_dir, "PAG5")
    return on.desc.select("id", F.lower(F.hex(keys.binary_key(keys.rearrange("v", on.p)))).alias("key"))


@query("fn_decimal", "SELECT o_orderstatus, CAST(sum(CAST(o_totalprice AS DECIMAL(12, 2))) AS VARCHAR) AS total FROM orders GROUP BY 1")
def fn_decimal(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.sum(F.col("o_totalprice").cast("decimal(12,2)")).cast("string").alias("total"))


@query("fn_null", "SELECT d.doc_id, coalesce(quality, -1) AS quality, nullif(toxic, 0) AS toxic, quality IS NOT DISTINCT FROM 1 AS good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def fn_null(spark, sf_dir):
    met = table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    return met.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("toxic", F.lit(0)).alias("toxic"), F.col("quality").eqNullSafe(1).alias("good"))


@query("udf_l2", f"{S.keyed('E64')}, o AS (SELECT id AS qid, vp AS q FROM r WHERE id % 100 = 0) SELECT qid, id, {S.l2('q', 'vp')} AS dist FROM r, o")
def udf_l2(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    rows = chains.keyed(on.desc, on.p)
    asked = rows.where("id % 100 = 0").select(F.col("id").alias("qid"), F.col("vp").alias("q"))
    return rows.crossJoin(small(asked, QUERY_BLOCK)).select("qid", "id", vector_distance("q", "vp").alias("dist"))


@query("udaf_vector_range", f"WITH d AS ({S.SETS['E64']}) SELECT dim, min(x) AS lo, max(x) AS hi FROM (SELECT CAST(generate_subscripts(v, 1) - 1 AS INTEGER) AS dim, unnest(v) AS x FROM d) GROUP BY dim")
def udaf_vector_range(spark, sf_dir):
    got = vector_range(On(spark, sf_dir, "E64").desc, "v")
    return got.select(F.posexplode(F.arrays_zip("lo", "hi")).alias("dim", "z")).select("dim", "z.lo", "z.hi")


@query("udtf_schedule", f"SELECT sec, n FROM ({S.schedule('normal', 60, S.ORDER_STORM)})")
def udtf_schedule(spark, sf_dir):
    """The table function called with the size of the storm of orders."""
    register(spark)
    size = _order_storm(spark, sf_dir).agg(F.count("*").alias("size"))
    return spark.sql("SELECT sec, n FROM {sized} AS s, LATERAL cardex_schedule('normal', 60, s.size)", sized=size)


@query("udf_rearrange", f"{S.keyed('PAG5')} SELECT id, array_to_string(vp, ',') AS vp FROM r")
def udf_rearrange(spark, sf_dir):
    on = On(spark, sf_dir, "PAG5")
    return on.desc.select("id", F.array_join(vector_rearrange(on.p)("v").cast("array<string>"), ",").alias("vp"))


@query("udtf_walk", f"{S.chained('PAG5')}, q AS (SELECT * FROM c WHERE id % 100 = 0) SELECT q.id AS qid, c.id, CAST(c.pos - q.pos AS INTEGER) AS step FROM q JOIN c ON c.pos BETWEEN q.pos - 5 AND q.pos + 5 AND c.pos <> q.pos")
def udtf_walk(spark, sf_dir):
    """The neighbours of every query by a table function called for each of them."""
    register(spark)
    on = On(spark, sf_dir, "PAG5")
    on.kept.positions().createOrReplaceTempView("cardex_nodes")
    search.locate(on.kept, on.asked()).createOrReplaceTempView("cardex_asked")
    return spark.sql("SELECT a.qid, n.id, w.step FROM cardex_asked a, LATERAL cardex_walk(a.pos_q, 5) w JOIN cardex_nodes n ON n.pos = w.pos")


@query("sql_search", f"{S.searched('E64', 10, 10)} SELECT * FROM topk")
def sql_search(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    on.kept.positions().createOrReplaceTempView("cardex_nodes")
    search.windowed(search.locate(on.kept, on.asked()), 10).createOrReplaceTempView("cardex_wanted")
    return spark.sql("""
      SELECT qid, CAST(rnk AS BIGINT) AS rnk, id, dist FROM (
        SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS rnk FROM (
          SELECT w.qid, n.id, aggregate(zip_with(w.qvp, n.vp, (x, y) -> CAST(x - y AS BIGINT) * (x - y)), 0L, (t, x) -> t + x) AS dist
          FROM cardex_wanted w JOIN cardex_nodes n ON n.pos = w.pos))
      WHERE rnk <= 10
    """)


@query("two_level_sort", f"{S.chained('ORD5')} SELECT id, pos FROM c")
def two_level_sort(spark, sf_dir):
    """Positions from range partitions written in order: the files' row counts give the offsets."""
    on = On(spark, sf_dir, "ORD5")
    path = folder(spark, "ranges")
    files.write_segmented(chains.keyed(on.desc, on.p), path, 8)
    rows = spark.read.parquet(path)
    sizes = rows.groupBy("bucket").agg(F.count("*").alias("n"))
    off = sizes.select("bucket", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("off"))
    inside = Window.partitionBy("bucket").orderBy("vp", "id")
    return rows.withColumn("rn", F.row_number().over(inside) - 1).join(F.broadcast(off), "bucket").select("id", (F.col("off") + F.col("rn")).cast("long").alias("pos"))

