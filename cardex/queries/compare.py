"""Queries for the baselines, the measures and the experiment workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.scratch import written
from ..operators import baselines, ingest, measures, search, storm
from ..operators import chain as chains
from ..sources.descriptors import table
from . import sqltext as S
from .method import SMALL, On, _each, _stormed
from .registry import query

D = {"E64": 64, "DOC27": 27, "DOC26": 26, "ORD5": 5, "LIN6": 6, "PAG5": 5}

# ---- baselines

for _how in ("task", "bisect"):
    for _s, _tail in _each(("E64", "ORD5"), "E64"):

        @query(f"seq_chain{'' if _how == 'task' else '_bisect'}{_tail}", f"{S.chained(_s)} SELECT id, pos, prev_id, next_id FROM c")
        def seq_chain(spark, sf_dir, s=_s, how=_how):
            on = On(spark, sf_dir, s)
            return baselines.sequential(on.stored, on.storm, how).links()


@query("rebuild_chain", f"{S.chained('LIN6')} SELECT id, pos, prev_id, next_id FROM c")
def rebuild_chain(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    return baselines.rebuild(on.base, on.storm, on.p).links()


for _s, _tail in _each(("E64", "DOC27", "PAG5"), "E64"):

    @query(f"knn_exact{_tail}", f"{S.searched(_s, 1, 10)} SELECT * FROM exact")
    def knn_exact(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return baselines.brute_force(on.desc, on.asked(), 10)


def _lsh_sql(s: str, bands: int = 4, bits: int = 6) -> str:
    d = D[s]
    codes = []
    for b in range(bands):
        terms = []
        for j in range(bits):
            signs = ", ".join("1" if ((b * 31 + j * 17 + x + 1) * 2654435761) % 1000003 % 2 == 0 else "-1" for x in range(d))
            terms.append(f"CASE WHEN list_sum(list_transform(range(1, {d + 1}), lambda i: ([{signs}])[i] * (v[i] - m.c[i]))) > 0 THEN {1 << j} ELSE 0 END")
        codes.append(" + ".join(terms))
    return f"""WITH d AS MATERIALIZED ({S.SETS[s]}), m AS (SELECT list(c ORDER BY i) AS c FROM (SELECT i, CAST(floor(avg(x) + 0.5) AS BIGINT) AS c FROM (SELECT unnest(v) AS x, generate_subscripts(v, 1) AS i FROM d WHERE id % 5 <> 4) GROUP BY i)),
h AS MATERIALIZED (SELECT id, v, [{', '.join(codes)}] AS code FROM d, m), e AS (SELECT id, v, unnest(code) AS code, generate_subscripts(code, 1) AS band FROM h),
q AS (SELECT * FROM e WHERE id % 100 = 0),
cand AS (SELECT DISTINCT q.id AS qid, e.id, {S.l2('q.v', 'e.v')} AS dist FROM q JOIN e USING (band, code) WHERE q.id <> e.id)
SELECT * FROM (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS BIGINT) AS rnk, id, dist FROM cand) WHERE rnk <= 10"""


for _s, _tail in _each(("E64", "DOC27"), "E64"):

    @query(f"knn_lsh{_tail}", _lsh_sql(_s))
    def knn_lsh(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return baselines.lsh(on.desc, on.asked(), baselines.centre_of(on.base), 10)


@query("knn_mllib_lsh")
def knn_mllib_lsh(spark, sf_dir):
    """Spark's own random-projection hashing on the raw embeddings."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector, vector_to_array

    v = F.col("embedding").cast("array<double>")
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), v.alias("v"), array_to_vector(v).alias("x"))
    model = BucketedRandomProjectionLSH(inputCol="x", outputCol="h", bucketLength=1.0, numHashTables=3, seed=1).fit(rows)
    coded = model.transform(rows).select("id", "v", F.transform("h", lambda one: F.get(vector_to_array(one), F.lit(0))).alias("code"))
    return baselines.nearest(coded, coded.where("id % 100 = 0"), 10, "code", "double").withColumn("dist", F.sqrt("dist"))


KD_DEPTH = 4


def _kd_sql(s: str, tree: int, depth: int = KD_DEPTH) -> str:
    """CTEs: base leaves (leaf) and every row's descent (desc0 ... ) of one tree, named by the tree."""
    out = [f"t{tree}l0 AS (SELECT id, v, CAST(1 AS BIGINT) AS node FROM base)", f"t{tree}q0 AS (SELECT id, v, CAST(1 AS BIGINT) AS node FROM d WHERE id % 5 = 4 OR id % 100 = 0)"]
    for level in range(depth):
        dim = f"p.p[{(level + 7 * tree) % D[s]} + 1] + 1"
        out.append(f"t{tree}x{level} AS MATERIALIZED (SELECT id, v, node, v[{dim}] AS x, row_number() OVER (PARTITION BY node ORDER BY v[{dim}], id) AS rn, count(*) OVER (PARTITION BY node) AS n FROM t{tree}l{level}, p)")
        out.append(f"t{tree}s{level} AS (SELECT node, arg_max(x, rn) AS val, arg_max(id, rn) AS last_id FROM t{tree}x{level} WHERE rn <= ceil(n / 2.0) GROUP BY node)")
        out.append(f"t{tree}l{level + 1} AS MATERIALIZED (SELECT id, v, node * 2 + CASE WHEN rn <= ceil(n / 2.0) THEN 0 ELSE 1 END AS node FROM t{tree}x{level})")
        out.append(f"t{tree}q{level + 1} AS MATERIALIZED (SELECT q.id, q.v, node * 2 + CASE WHEN q.v[{dim}] < val OR (q.v[{dim}] = val AND q.id <= last_id) THEN 0 ELSE 1 END AS node FROM t{tree}q{level} q JOIN t{tree}s{level} USING (node), p)")
    return ",\n".join(out)


def _trees(on: On, trees: int = 2) -> list[tuple[DataFrame, DataFrame]]:
    return [baselines.kd_leaves(on.base, on.p, KD_DEPTH, t, written) for t in range(trees)]


@query("kd_leaves", f"{S.keyed('E64')}, {_kd_sql('E64', 0)}, {_kd_sql('E64', 1)} SELECT 0 AS tree, id, node FROM t0l{KD_DEPTH} UNION ALL SELECT 1, id, node FROM t1l{KD_DEPTH}")
def kd_leaves(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return ingest.union_of(*[rows.select(F.lit(t).alias("tree"), "id", "node") for t, (rows, _) in enumerate(_trees(on))])


@query("kd_insert", f"{S.keyed('E64')}, {_kd_sql('E64', 0)} SELECT id, node FROM t0q{KD_DEPTH} WHERE id % 5 = 4")
def kd_insert(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    _, splits = baselines.kd_leaves(on.base, on.p, KD_DEPTH, 0, written)
    return baselines.kd_descend(on.storm, splits, on.p, KD_DEPTH, 0).select("id", "node")


KD_SQL = f"""{S.keyed('E64')}, {_kd_sql('E64', 0)}, {_kd_sql('E64', 1)}, f AS (SELECT id FROM d WHERE id % 100 = 0),
cand AS (SELECT DISTINCT * FROM (SELECT q.id AS qid, l.id, {S.l2('q.v', 'l.v')} AS dist FROM t0q{KD_DEPTH} q JOIN t0l{KD_DEPTH} l USING (node) UNION ALL SELECT q.id, l.id, {S.l2('q.v', 'l.v')} FROM t1q{KD_DEPTH} q JOIN t1l{KD_DEPTH} l USING (node)) WHERE qid IN (SELECT id FROM f) AND qid <> id)
SELECT * FROM (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS BIGINT) AS rnk, id, dist FROM cand) WHERE rnk <= 10"""


@query("knn_kd", KD_SQL)
def knn_kd(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    grown = _trees(on)
    asked = [baselines.kd_descend(on.asked(), splits, on.p, KD_DEPTH, t) for t, (_, splits) in enumerate(grown)]
    return baselines.kd_search([rows for rows, _ in grown], asked, 10)


CONTROL_SQL = f"""{S.keyed('E64')}, h AS MATERIALIZED (SELECT id, vp, row_number() OVER (ORDER BY md5(CAST(id AS VARCHAR))) - 1 AS pos FROM r), q AS (SELECT * FROM h WHERE id % 100 = 0),
cand AS (SELECT q.id AS qid, h.id, {S.l2('q.vp', 'h.vp')} AS dist FROM q JOIN h ON h.pos BETWEEN q.pos - 20 AND q.pos + 20 AND h.id <> q.id)
SELECT * FROM (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS BIGINT) AS rnk, id, dist FROM cand) WHERE rnk <= 10"""


@query("control_window", CONTROL_SQL)
def control_window(spark, sf_dir):
    """The same window and ranking over an order that means nothing."""
    on = On(spark, sf_dir, "E64")
    order = baselines.hashed_order(on.desc, on.p)
    asked = order.positions().join(on.asked().select("id"), "id").select(F.col("id").alias("qid"), F.col("vp").alias("qvp"), F.col("pos").alias("pos_q"))
    return search.topk(search.distances(search.candidates(order, asked, 20)), 10)


# ---- measures


def _cells(size: str, shapes=storm.SHAPES, frames=storm.FRAMES) -> list[tuple[str, int, str]]:
    return [(s, f, S.schedule(s, f, size)) for s in shapes for f in frames]


STATS_SQL = "CAST(sum(n) AS BIGINT) AS size, round(avg(n), 6) AS mean_rate, round(stddev_pop(n), 6) AS std_rate, max(n) AS peak, round(stddev_pop(n) / avg(n), 6) AS std_over_mean, round(max(n) / avg(n), 6) AS peak_over_mean"
ORDER_STORM = S.ORDER_STORM


def _grid(spark, sf_dir, shapes=storm.SHAPES, frames=storm.FRAMES) -> DataFrame:
    size = table(spark, sf_dir, "orders").where("o_orderkey % 5 = 4").count()
    cells = [storm.rate_stats(storm.schedule(spark, s, f, size)).select(F.lit(s).alias("shape"), F.lit(f).alias("frame"), "*") for s in shapes for f in frames]
    return reduce(DataFrame.unionByName, cells)


def _grid_sql(shapes=storm.SHAPES, frames=storm.FRAMES) -> str:
    return " UNION ALL ".join(f"(SELECT '{s}' AS shape, {f} AS frame, {STATS_SQL} FROM ({q}))" for s, f, q in _cells(ORDER_STORM, shapes, frames))


@query("iir_stats", _grid_sql(frames=(60,)))
def iir_stats(spark, sf_dir):
    return _grid(spark, sf_dir, frames=(60,))


@query("iir_grid", _grid_sql())
def iir_grid(spark, sf_dir):
    return _grid(spark, sf_dir)


@query("burstiness", f"SELECT shape, round(avg(std_over_mean), 6) AS std_over_mean, round(avg(peak_over_mean), 6) AS peak_over_mean FROM ({_grid_sql()}) GROUP BY shape")
def burstiness(spark, sf_dir):
    return _grid(spark, sf_dir).groupBy("shape").agg(F.round(F.avg("std_over_mean"), 6).alias("std_over_mean"), F.round(F.avg("peak_over_mean"), 6).alias("peak_over_mean"))


def _keyed(on: On, shape: str, frame: int, length: int = 1) -> tuple[DataFrame, DataFrame]:
    """Keyed base rows, and keyed storm rows with their step."""
    steps = storm.assign_steps(on.storm, storm.schedule(on.spark, shape, frame, on.storm), length)
    return chains.keyed(on.base, on.p).select("id", "pk"), steps.select("id", keys.primary(keys.rearrange("v", on.p)).alias("pk"), "step")


@query("isf_model", f"{S.costed('ORD5', 5, 4, 'exp', 60)} SELECT seqc.cost AS sequential, round(s.t, 4) AS storm, round(seqc.cost / s.t, 6) AS isf FROM seqc, (SELECT sum(total) AS t FROM per2) s")
def isf_model(spark, sf_dir):
    return measures.modelled_isf(*_keyed(On(spark, sf_dir, "ORD5"), "exp", 60), 5, 4)


def _table1_cte(s: str, shape: str, frame: int, m: int) -> str:
    return f"(SELECT '{s}' AS descriptors, '{shape}' AS shape, {frame} AS frame, {m} AS m, x.isf FROM ({S.costed(s, D[s], m, shape, frame)} SELECT round(seqc.cost / s.t, 6) AS isf FROM seqc, (SELECT sum(total) AS t FROM per2) s) x)"


def _table1(spark, sf_dir, sets, shapes=storm.SHAPES, frames=storm.FRAMES, ms=(4,)) -> DataFrame:
    out = []
    for s in sets:
        on = On(spark, sf_dir, s)
        base = written(chains.keyed(on.base, on.p).select("id", "pk"), "base")
        arriving = written(storm.ranked_by_id(on.storm.select("id", keys.primary(keys.rearrange("v", on.p)).alias("pk"))), "storm")
        size = arriving.count()
        plan = lambda shape, frame: storm.cells_of(storm.schedule(spark, shape, frame, size)).select(F.lit(shape).alias("shape"), F.lit(frame).alias("frame"), "sec", "lo", "hi", "cell")
        plans = written(ingest.union_of(*[plan(shape, frame) for shape in shapes for frame in frames]).coalesce(1), "plans")
        out.append(measures.cell_costs(base, arriving, plans, D[s], ms).select(F.lit(s).alias("descriptors"), "shape", "frame", "m", "isf"))
    return reduce(DataFrame.unionByName, out)


@query("table1_model", " UNION ALL ".join(_table1_cte("ORD5", a, f, 4) for a in storm.SHAPES for f in storm.FRAMES))
def table1_model(spark, sf_dir):
    """Modelled speedup of all twenty cells; the clock's are in the bench."""
    return _table1(spark, sf_dir, ("ORD5",))


@query("table1_model_doc27", " UNION ALL ".join(_table1_cte("DOC27", a, f, 4) for a in storm.SHAPES for f in (60, 300)))
def table1_model_doc27(spark, sf_dir):
    return _table1(spark, sf_dir, ("DOC27",), frames=(60, 300))


@query("isf_model_by_m", " UNION ALL ".join(_table1_cte("ORD5", a, f, m) for a in ("log", "normal") for f in (60, 300) for m in (1, 4, 40)))
def isf_model_by_m(spark, sf_dir):
    return _table1(spark, sf_dir, ("ORD5",), ("log", "normal"), (60, 300), (1, 4, 40))


@query("isf_grand_mean", f"SELECT descriptors, round(avg(isf), 5) AS isf FROM ({' UNION ALL '.join(_table1_cte('ORD5', a, f, 4) for a in storm.SHAPES for f in storm.FRAMES)}) GROUP BY descriptors")
def isf_grand_mean(spark, sf_dir):
    return _table1(spark, sf_dir, ("ORD5",)).groupBy("descriptors").agg(F.round(F.avg("isf"), 5).alias("isf"))


@query("cost_phases", f"{S.costed('ORD5', 5, 4, 'normal', 60, 10)} SELECT step, x, n_keys, stored, round(map1, 4) AS map1, round(combine, 4) AS combine, round(map2, 4) AS map2, round(reduce, 4) AS reduce, round(total, 4) AS total FROM per2")
def cost_phases(spark, sf_dir):
    costs = measures.step_costs(*_keyed(On(spark, sf_dir, "ORD5"), "normal", 60, 10), 5, 4)
    return costs.select("step", "x", "n_keys", "stored", *[F.round(c, 4).alias(c) for c in ("map1", "combine", "map2", "reduce", "total")])


@query("cost_sequential", f"{S.costed('ORD5', 5, 4, 'log', 60)} SELECT cost, n_rows FROM seqc")
def cost_sequential(spark, sf_dir):
    return measures.sequential_cost(measures.arrivals(*_keyed(On(spark, sf_dir, "ORD5"), "log", 60)), 5)


for _s, _tail in _each(("LIN6", "DOC27"), "LIN6"):

    @query(
        f"segment_stats{_tail}",
        f"""{S.keyed(_s)}, b AS (SELECT pk, count(*) AS v FROM r WHERE id % 5 <> 4 GROUP BY pk), s AS (SELECT DISTINCT pk FROM r WHERE id % 5 = 4), j AS (SELECT coalesce(v, 0) AS v FROM s LEFT JOIN b USING (pk)), n AS (SELECT count(*) AS n FROM base)
SELECT count(*) AS n_keys, round(avg(v), 6) AS mean_v, max(v) AS max_v, quantile_cont(CAST(v AS DOUBLE), 0.95) AS p95_v, round(avg(v / CAST(n AS DOUBLE)), 8) AS mean_share, count(*) FILTER (WHERE v = 0) AS unseen_keys FROM j, n""",
    )
    def segment_stats(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return measures.segment_stats(chains.keyed(on.base, on.p), chains.keyed(on.storm, on.p))


for _s, _tail in _each(("E64", "DOC27", "ORD5"), "E64"):

    @query(f"agreement{_tail}", f"WITH d AS ({S.SETS[_s]}) SELECT count(*) AS n_rows, CAST(0 AS BIGINT) AS n_different FROM d")
    def agreement(spark, sf_dir, s=_s):
        """Storm ingest against one-by-one insertion: no row may differ."""
        on = On(spark, sf_dir, s)
        return measures.agreement(ingest.ingest_step(on.stored, on.storm).links(), baselines.sequential(on.stored, on.storm).links())


RECALL_SQL = "SELECT CAST(count(*) AS BIGINT) AS n_queries, round(avg(r), 6) AS recall FROM (SELECT e.qid, count(t.id) / CAST(count(*) AS DOUBLE) AS r FROM exact e LEFT JOIN topk t ON e.qid = t.qid AND e.id = t.id GROUP BY e.qid)"

for _s, _tail in _each(("E64", "DOC27", "DOC26", "PAG5"), "E64"):

    @query(f"recall_at_k{_tail}", f"{S.searched(_s, 40, 10)} {RECALL_SQL}")
    def recall_at_k(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return measures.recall(search.search(on.kept, on.asked(), 40, 10), baselines.brute_force(on.desc, on.asked(), 10))


def _recall_of(found_sql: str, s: str) -> str:
    """Recall@10 of a search's statement against all pairs."""
    return f"""WITH found AS ({found_sql}), truth AS (WITH d AS MATERIALIZED ({S.SETS[s]}) SELECT * FROM (SELECT q.id AS qid, d.id, row_number() OVER (PARTITION BY q.id ORDER BY {S.l2('q.v', 'd.v')}, d.id) AS rnk FROM d q JOIN d ON q.id <> d.id WHERE q.id % 100 = 0) WHERE rnk <= 10)
SELECT CAST(count(*) AS BIGINT) AS n_queries, round(avg(r), 6) AS recall FROM (SELECT t.qid, count(f.id) / CAST(count(*) AS DOUBLE) AS r FROM truth t LEFT JOIN found f ON f.qid = t.qid AND f.id = t.id GROUP BY t.qid)"""


@query("recall_lsh", _recall_of(_lsh_sql("E64"), "E64"))
def recall_lsh(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return measures.recall(baselines.lsh(on.desc, on.asked(), baselines.centre_of(on.base), 10), baselines.brute_force(on.desc, on.asked(), 10))


@query("recall_kd", _recall_of(KD_SQL, "E64"))
def recall_kd(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return measures.recall(knn_kd(spark, sf_dir), baselines.brute_force(on.desc, on.asked(), 10))


@query("label_precision", f"{S.searched('E64', 40, 10)}, j AS (SELECT t.qid, avg(CASE WHEN a.label = b.label THEN 1.0 ELSE 0.0 END) AS r FROM topk t JOIN embeddings a ON a.vec_id = t.id JOIN embeddings b ON b.vec_id = t.qid GROUP BY t.qid) SELECT round(avg(r), 6) AS precision FROM j")
def label_precision(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    labels = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "label")
    return measures.label_agreement(search.search(on.kept, on.asked(), 40, 10), labels)


COST_N_SQL = f"""{S.keyed('ORD5')}, b AS (SELECT pk, count(*) AS v FROM r WHERE id % 5 <> 4 GROUP BY pk), s AS (SELECT r.*, coalesce(v, 0) AS v FROM r LEFT JOIN b USING (pk) WHERE id % 5 = 4)
SELECT f.times, (SELECT count(*) FROM base) * f.times AS n_stored, round(sum(CASE WHEN v > 1 THEN v * log2(CAST(v AS DOUBLE)) ELSE 0.0 END + 5) / count(*), 6) AS cost_each FROM s, (SELECT unnest([1, 2, 4]) AS times) f GROUP BY f.times"""


@query("cost_vs_n", COST_N_SQL)
def cost_vs_n(spark, sf_dir):
    """N doubled by rows of keys that the storm does not have, V as it was: the cost of an image stays."""
    on = On(spark, sf_dir, "ORD5")
    base = chains.keyed(on.base, on.p).select("id", "pk")
    arriving = chains.keyed(on.storm, on.p).select("id", "pk")
    out = []
    for times in (1, 2, 4):
        grown = base.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).select("id", (F.col("pk") + F.col("copy") * 1_000_000).alias("pk"))
        seen = arriving.join(grown.groupBy("pk").agg(F.count("*").alias("v")), "pk", "left").select(F.coalesce("v", F.lit(0)).alias("v"))
        cost = F.when(F.col("v") > 1, F.col("v") * F.log2(F.col("v").cast("double"))).otherwise(F.lit(0.0)) + 5
        total = grown.agg(F.count("*").alias("n_stored"))
        out.append(seen.agg(F.round(F.sum(cost) / F.count("*"), 6).alias("cost_each")).crossJoin(total).select(F.lit(times).alias("times"), "n_stored", "cost_each"))
    return reduce(DataFrame.unionByName, out)


BACKLOG_SQL = f"""{S.costed('ORD5', 5, 4, 'normal', 60)}, w AS (SELECT s.sec, CAST(coalesce(total, 0.0) AS DOUBLE) AS cost FROM s LEFT JOIN per2 ON per2.step = s.sec), walk AS (SELECT sec, cost, sum(cost - 200.0) OVER (ORDER BY sec) AS x FROM w)
SELECT sec, round(cost, 4) AS cost, round(x - least(0.0, min(x) OVER (ORDER BY sec)), 4) AS backlog FROM walk"""


@query("backlog", BACKLOG_SQL)
def backlog(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    costs = measures.step_costs(*_keyed(on, "normal", 60), 5, 4)
    seconds = storm.schedule(spark, "normal", 60, on.storm).select("sec")
    return measures.backlog(seconds.join(costs, F.col("sec") == F.col("step"), "left").select("sec", F.coalesce("total", F.lit(0.0)).alias("cost")), 200.0)


BOTH_SQL = f"""{S.costed('ORD5', 5, 4, 'normal', 60)}, one AS (SELECT sec, sum(CASE WHEN v > 1 THEN v * log2(CAST(v AS DOUBLE)) ELSE 0.0 END + 5) AS total FROM seen GROUP BY sec),
w AS (SELECT 'storm' AS method, s.sec, CAST(coalesce(total, 0.0) AS DOUBLE) AS cost FROM s LEFT JOIN per2 ON per2.step = s.sec UNION ALL SELECT 'one by one', s.sec, CAST(coalesce(total, 0.0) AS DOUBLE) FROM s LEFT JOIN one USING (sec)),
walk AS (SELECT method, sec, cost, sum(cost - 200.0) OVER (PARTITION BY method ORDER BY sec) AS x FROM w)
SELECT method, sec, round(cost, 3) AS cost, round(x - least(0.0, min(x) OVER (PARTITION BY method ORDER BY sec)), 3) AS backlog FROM walk"""


@query("backlog_both", BOTH_SQL)
def backlog_both(spark, sf_dir):
    """Work left after each second, when both methods may spend the same in one."""
    on = On(spark, sf_dir, "ORD5")
    base, arriving = _keyed(on, "normal", 60)
    seconds = storm.schedule(spark, "normal", 60, on.storm).select("sec")
    out = []
    for method, costs in (("storm", measures.step_costs(base, arriving, 5, 4).select("step", "total")), ("one by one", measures.sequential_by_second(measures.arrivals(base, arriving), 5))):
        work = seconds.join(costs, F.col("sec") == F.col("step"), "left").select("sec", F.coalesce("total", F.lit(0.0)).alias("cost"))
        out.append(measures.backlog(work, 200.0, 3).select(F.lit(method).alias("method"), "sec", "cost", "backlog"))
    return reduce(DataFrame.unionByName, out)


# ---- workloads


@query("split_counts", " UNION ALL ".join(f"(SELECT '{s}' AS descriptors, count(*) FILTER (WHERE id % 5 <> 4) AS base, count(*) FILTER (WHERE id % 5 = 4) AS storm FROM ({S.SETS[s]}))" for s in SMALL))
def split_counts(spark, sf_dir):
    one = lambda s: On(spark, sf_dir, s).desc.agg(F.count_if(F.col("id") % 5 != 4).alias("base"), F.count_if(F.col("id") % 5 == 4).alias("storm")).select(F.lit(s).alias("descriptors"), "base", "storm")
    return reduce(DataFrame.unionByName, [one(s) for s in SMALL])


for _shape in storm.SHAPES:

    @query(f"schedule_{_shape}", f"SELECT sec, n, upto FROM ({S.schedule(_shape, 120, ORDER_STORM)})")
    def schedule(spark, sf_dir, shape=_shape):
        return storm.schedule(spark, shape, 120, table(spark, sf_dir, "orders").where("o_orderkey % 5 = 4"))


@query("fig1_curves", " UNION ALL ".join(f"(SELECT '{s}' AS shape, sec, n FROM ({S.schedule(s, 300, ORDER_STORM)}))" for s in ("log", "normal")))
def fig1_curves(spark, sf_dir):
    arriving = table(spark, sf_dir, "orders").where("o_orderkey % 5 = 4")
    return reduce(DataFrame.unionByName, [storm.schedule(spark, s, 300, arriving).select(F.lit(s).alias("shape"), "sec", "n") for s in ("log", "normal")])


ACCURACY = (5, 20, 80)


@query("accuracy_preserved", " UNION ALL ".join(f"(SELECT {2 * w} AS radius, x.recall AS one_by_one, x.recall AS storm FROM ({S.searched('DOC27', w, 10)} {RECALL_SQL}) x)" for w in ACCURACY))
def accuracy_preserved(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    asked = written(on.asked(), "queries")
    truth = written(baselines.brute_force(on.desc, asked, 10), "truth")
    kept = lambda c: chains.replace(c, nodes=written(c.nodes, "nodes"), directory=written(c.directory, "directory"))
    both = [kept(baselines.sequential(on.stored, on.storm)), kept(_stormed(on, "log", 60, 20))]
    rows = []
    for w in ACCURACY:
        a, b = (measures.recall(search.search(c, asked, w, 10), truth) for c in both)
        rows.append(a.select(F.lit(2 * w).alias("radius"), F.col("recall").alias("one_by_one")).crossJoin(b.select(F.col("recall").alias("storm"))))
    return reduce(DataFrame.unionByName, rows)


@query("fig2_candidates", " UNION ALL ".join(f"(SELECT {2 * w} AS radius, x.n AS n_candidates FROM ({S.searched('DOC27', w, 10)} SELECT count(*) AS n FROM cand) x)" for w in (5, 10, 20, 40, 80)))
def fig2_candidates(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    located = written(search.locate(on.kept, on.asked()), "located")
    one = lambda w: search.candidates(on.kept, located, w).agg(F.count("*").alias("n_candidates")).select(F.lit(2 * w).alias("radius"), "n_candidates")
    return reduce(DataFrame.unionByName, [one(w) for w in (5, 10, 20, 40, 80)])


@query("ablation_priority", " UNION ALL ".join(f"(SELECT '{r}' AS rule, x.recall FROM ({S.searched('DOC27', 20, 10, rule=r)} {RECALL_SQL}) x)" for r in ("vc_desc", "vc_asc", "identity", "hash")))
def ablation_priority(spark, sf_dir):
    out = []
    for rule in ("vc_desc", "vc_asc", "identity", "hash"):
        on = On(spark, sf_dir, "DOC27", rule)
        out.append(measures.recall(search.search(on.kept, on.asked(), 20, 10), baselines.brute_force(on.desc, on.asked(), 10)).select(F.lit(rule).alias("rule"), "recall"))
    return reduce(DataFrame.unionByName, out)


EVENTS_SQL = "WITH h AS (SELECT event_type, date_trunc('hour', ts) AS hour, count(*) AS n FROM events GROUP BY ALL) SELECT event_type, count(*) AS n_hours, CAST(sum(n) AS BIGINT) AS n_events, round(avg(n), 6) AS mean_rate, round(stddev_pop(n), 6) AS std_rate, round(max(n) / avg(n), 6) AS peak_over_mean FROM h GROUP BY event_type"


@query("events_rate", EVENTS_SQL)
def events_rate(spark, sf_dir):
    hours = table(spark, sf_dir, "events").groupBy("event_type", F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("n"))
    return hours.groupBy("event_type").agg(F.count("*").alias("n_hours"), F.sum("n").alias("n_events"), F.round(F.avg("n"), 6).alias("mean_rate"), F.round(F.stddev_pop("n"), 6).alias("std_rate"), F.round(F.max("n") / F.avg("n"), 6).alias("peak_over_mean"))


