"""Queries for the methods: counting, ordering, the chain, storm ingest, search."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.scratch import folder, written
from ..operators import chain as chains
from ..operators import ingest, priority, search, storm
from ..operators.store import Store
from ..sources.descriptors import accepted_and_rejected, base_and_storm, descriptors, text_queries
from . import sqltext as S
from .registry import query


@dataclass
class On:
    """A descriptor set on a data folder, with what most queries need of it."""

    spark: SparkSession
    sf_dir: str
    name: str
    rule: str = "vc_desc"

    @cached_property
    def desc(self) -> DataFrame:
        found = descriptors(self.spark, self.sf_dir, self.name)
        # letter counts of texts cost far more than reading them back
        return written(found, "descriptors") if self.name.startswith("DOC") else found

    @property
    def base(self) -> DataFrame:
        return base_and_storm(self.desc)[0]

    @property
    def storm(self) -> DataFrame:
        return base_and_storm(self.desc)[1]

    @cached_property
    def p(self) -> list[int]:
        return priority.order(priority.value_cardinality(self.base), self.rule)

    @cached_property
    def chain(self) -> chains.Chain:
        """Over all rows, ordered by the base's priorities."""
        return chains.build(self.desc, self.p)

    @cached_property
    def stored(self) -> chains.Chain:
        """Over the base alone."""
        return chains.build(self.base, self.p)

    @cached_property
    def kept(self) -> chains.Chain:
        """The chain over all rows, written once: a search reads it several times."""
        return chains.Chain(written(self.chain.nodes, "nodes"), written(self.chain.directory, "directory"), self.p)

    @cached_property
    def adaptive(self) -> chains.Chain:
        """Over the base, segments above 16 rows cut by longer prefixes."""
        return chains.build(self.base, self.p, max_rows=16)

    def asked(self) -> DataFrame:
        """The queries: every row whose id is divisible by 100."""
        return self.desc.where(F.col("id") % 100 == 0)

    def first_queries(self, n: int = 50) -> DataFrame:
        """A few rows of the storm, for tests."""
        return self.storm.orderBy("id").limit(n)


def text(array: Column) -> Column:
    """An array as one string: value hashes are safest on scalars."""
    return F.array_join(array.cast("array<string>"), ",")


SMALL = ("E64", "DOC27", "ORD5", "PAG5", "LIN6")


def _each(sets: tuple[str, ...], first: str):
    """Names with the set's suffix; the first set also carries the plain name."""
    for s in sets:
        yield s, "" if s == first else f"_{s.lower()}"


for _s, _tail in _each(("E64", "LIN6"), "E64"):

    @query(f"vc_exact{_tail}", f"WITH base AS (SELECT * FROM ({S.SETS[_s]}) WHERE id % 5 <> 4) {S.vc()}")
    def vc_exact(spark, sf_dir, s=_s):
        return priority.value_cardinality(On(spark, sf_dir, s).base)


@query("vc_approx_ok", f"WITH base AS (SELECT * FROM ({S.SETS['LIN6']}) WHERE id % 5 <> 4) SELECT dim, true AS within FROM ({S.vc()})")
def vc_approx_ok(spark, sf_dir):
    base = On(spark, sf_dir, "LIN6").base
    near = priority.value_cardinality(base, "approx", 0.02).withColumnRenamed("vc", "near")
    return priority.value_cardinality(base).join(near, "dim").select("dim", (F.abs(F.col("near") - F.col("vc")) <= 0.06 * F.col("vc")).alias("within"))


@query("vc_merge_ok", f"WITH d AS ({S.SETS['LIN6']}) SELECT dim, true AS within FROM ({S.vc('d')})")
def vc_merge_ok(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    merged = priority.vc_merge(priority.vc_sketch(on.base), priority.vc_sketch(on.storm)).withColumnRenamed("vc", "near")
    return priority.value_cardinality(on.desc).join(merged, "dim").select("dim", (F.abs(F.col("near") - F.col("vc")) <= 0.03 * F.col("vc")).alias("within"))


def _rule_sql(s: str, rule: str) -> str:
    return f"WITH base AS (SELECT * FROM ({S.SETS[s]}) WHERE id % 5 <> 4) SELECT '{rule}' AS rule, dim, vc, CAST(row_number() OVER (ORDER BY {S.ORDER_RULES[rule]}) - 1 AS INTEGER) AS rank FROM ({S.vc()})"


for _s, _tail in _each(SMALL, "E64"):

    @query(f"priority_vector{_tail}", _rule_sql(_s, "vc_desc"))
    def priority_vector(spark, sf_dir, s=_s):
        return priority.ranked(priority.value_cardinality(On(spark, sf_dir, s).base)).select(F.lit("vc_desc").alias("rule"), "dim", "vc", "rank")


@query("priority_rules", " UNION ALL ".join(f"({_rule_sql('ORD5', r)})" for r in priority.RULES))
def priority_rules(spark, sf_dir):
    vc = priority.value_cardinality(On(spark, sf_dir, "ORD5").base)
    return ingest.union_of(*[priority.ranked(vc, r).select(F.lit(r).alias("rule"), "dim", "vc", "rank") for r in priority.RULES])


for _s, _tail in _each(("PAG5", "E64"), "PAG5"):

    @query(f"rearranged{_tail}", f"{S.keyed(_s)} SELECT id, array_to_string(vp, ',') AS vp FROM r")
    def rearranged(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return on.desc.select("id", text(keys.rearrange("v", on.p)).alias("vp"))


@query("primary_keys", f"{S.keyed('ORD5')} SELECT pk, count(*) AS n, array_to_string(min(vp[1:2]), ',') AS first_pair FROM r GROUP BY pk")
def primary_keys(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    rows = chains.keyed(on.desc, on.p)
    return rows.groupBy("pk").agg(F.count("*").alias("n"), F.min(keys.segment("vp", 2)).alias("f")).select("pk", "n", text(F.col("f")).alias("first_pair"))


@query("binary_key_order_ok", f"{S.keyed('DOC27')} SELECT CAST(count(*) AS BIGINT) AS n_rows, CAST(0 AS BIGINT) AS n_different FROM r")
def binary_key_order_ok(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    rows = chains.keyed(on.desc, on.p).withColumn("key", keys.binary_key("vp"))
    inside = Window.partitionBy("pk")
    both = rows.select(F.row_number().over(inside.orderBy("vp", "id")).alias("a"), F.row_number().over(inside.orderBy("key", "id")).alias("b"))
    return both.agg(F.count("*").alias("n_rows"), F.count_if(F.col("a") != F.col("b")).alias("n_different"))


for _s, _tail in _each(SMALL, "E64"):

    @query(f"chain_build{_tail}", f"{S.chained(_s)} SELECT id, pos, prev_id, next_id FROM c")
    def chain_build(spark, sf_dir, s=_s):
        return On(spark, sf_dir, s).chain.links()


@query("chain_positions", f"{S.chained('LIN6')} SELECT id, pk, pos FROM c")
def chain_positions(spark, sf_dir):
    return On(spark, sf_dir, "LIN6").chain.positions().select("id", "pk", "pos")


@query("chain_links", f"{S.chained('ORD5')} SELECT id, prev_id, next_id FROM c")
def chain_links(spark, sf_dir):
    return On(spark, sf_dir, "ORD5").chain.links().select("id", "prev_id", "next_id")


@query("chain_prefixes", f"{S.chained('LIN6')} SELECT id, pos, prev_id, next_id FROM c")
def chain_prefixes(spark, sf_dir):
    """Segments by two components: the same chain."""
    on = On(spark, sf_dir, "LIN6")
    return chains.build(on.desc, on.p, r=2).links()


@query("chain_adaptive", f"{S.chained('LIN6')} SELECT id, pos, prev_id, next_id FROM c")
def chain_adaptive(spark, sf_dir):
    """Segments above 16 rows cut by longer prefixes: the same chain."""
    on = On(spark, sf_dir, "LIN6")
    return chains.build(on.desc, on.p, max_rows=16).links()


@query("hot_segments", f"{S.keyed('LIN6')}, a AS (SELECT vp[1:1] AS prefix, count(*) AS n FROM r GROUP BY 1 HAVING count(*) > 25), b AS (SELECT vp[1:2] AS prefix, count(*) AS n FROM r WHERE vp[1:1] IN (SELECT prefix FROM a) GROUP BY 1 HAVING count(*) > 25) SELECT array_to_string(prefix, ',') AS prefix, CAST(len(prefix) AS INTEGER) AS r, n FROM (SELECT * FROM a UNION ALL SELECT * FROM b)")
def hot_segments(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    found = chains.hot_prefixes(chains.keyed(on.desc, on.p), 25, 3)
    return ingest.union_of(*found).select(text(F.col("prefix")).alias("prefix"), F.size("prefix").alias("r"), "n")


@query("chain_walk_ok", f"{S.chained('PAG5')} SELECT id, pos FROM c")
def chain_walk_ok(spark, sf_dir):
    return chains.rank_by_pointers(On(spark, sf_dir, "PAG5").chain.links(), written)


@query("chain_invariants", "SELECT CAST(count(*) AS BIGINT) AS n_rows, CAST(1 AS BIGINT) AS heads, CAST(1 AS BIGINT) AS tails, CAST(0 AS BIGINT) AS broken, CAST(0 AS BIGINT) AS out_of_order FROM documents")
def chain_invariants(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    return chains.check(on.chain.links(), on.chain.positions())


@query("segment_fetch", f"{S.keyed('ORD5')} SELECT id, pk, array_to_string(vp, ',') AS vp FROM r WHERE id % 5 <> 4 AND pk IN (SELECT pk FROM r WHERE id % 5 = 4)")
def segment_fetch(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    store = Store(spark, folder(spark, "store"))
    store.write_base(on.stored)
    asked = chains.keyed(on.storm, on.p)
    return store.segments(asked).select("id", "pk", text(F.col("vp")).alias("vp"))


def _locate_sql(s: str, condition: str) -> str:
    return f"{S.keyed(s)}, b AS (SELECT * FROM r WHERE id % 5 <> 4), q AS (SELECT * FROM r WHERE {condition or 'id % 5 = 4'}) SELECT q.id AS qid, CAST(count(b.id) AS BIGINT) AS pos_q FROM q LEFT JOIN b ON b.vp < q.vp GROUP BY q.id"


@query("locate_one", _locate_sql("PAG5", "id % 100 = 0"))
def locate_one(spark, sf_dir):
    on = On(spark, sf_dir, "PAG5")
    return search.locate(on.stored, on.asked(), indexed=False).select("qid", "pos_q")


@query("storm_steps", f"{S.stepped('ORD5', 'normal', 60)} SELECT id, sec, step FROM st")
def storm_steps(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    return storm.assign_steps(on.storm, storm.schedule(spark, "normal", 60, on.storm)).select("id", "sec", "step")


@query("phase1_keyed", f"{S.keyed('DOC27')} SELECT id, pk, array_to_string(vp, ',') AS vp FROM r WHERE id % 5 = 4")
def phase1_keyed(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    return ingest.key_step(on.storm, on.p).select("id", "pk", text(F.col("vp")).alias("vp"))


GROUPS_SQL = f"{S.keyed('ORD5')} SELECT pk, count(*) AS n, string_agg(CAST(id AS VARCHAR), ',' ORDER BY vp, id) AS ids FROM r WHERE id % 5 = 4 GROUP BY pk"


def _groups(spark, sf_dir, form):
    on = On(spark, sf_dir, "ORD5")
    grouped = ingest.group_step(ingest.key_step(on.storm, on.p), form)
    if form == "rows":
        return grouped.groupBy("pk").agg(F.count("*").alias("n"), F.array_sort(F.collect_list(F.struct("vp", "id"))).alias("items")).select("pk", "n", text(F.col("items.id")).alias("ids"))
    return grouped.select(F.col("seg")[0].alias("pk"), F.size("items").cast("long").alias("n"), text(F.col("items.id")).alias("ids"))


for _form, _name in (("arrays", "phase2_groups"), ("two_level", "phase2_two_level"), ("rows", "phase2_rows")):

    @query(_name, GROUPS_SQL)
    def phase2(spark, sf_dir, form=_form):
        return _groups(spark, sf_dir, form)


SUBLISTS_SQL = f"{S.keyed('ORD5')} SELECT id, pk, CAST(row_number() OVER (PARTITION BY pk ORDER BY vp, id) - 1 AS BIGINT) AS rank FROM r WHERE pk IN (SELECT pk FROM r WHERE id % 5 = 4)"

for _how, _name in (("window", "phase3_sublists"), ("cogroup", "phase3_cogroup"), ("bisect", "phase3_bisect")):

    @query(_name, SUBLISTS_SQL)
    def phase3(spark, sf_dir, how=_how):
        on = On(spark, sf_dir, "ORD5")
        rows = ingest.key_step(on.storm, on.p)
        return ingest.merge_segments(rows, ingest.fetch(on.stored.nodes, rows), how).select("id", "pk", "rank")


for _how in ("single", "directory"):

    @query(f"phase4_{_how}", f"{S.chained('ORD5')} SELECT id, pos, prev_id, next_id FROM c")
    def phase4(spark, sf_dir, how=_how):
        on = On(spark, sf_dir, "ORD5")
        rows = ingest.key_step(on.storm, on.p)
        return ingest.splice(on.stored, ingest.merge_segments(rows, ingest.fetch(on.stored.nodes, rows)), how).links()


for _s, _tail in _each(("E64", "DOC27", "PAG5", "LIN6"), "E64"):

    @query(f"ingest_step{_tail}", f"{S.chained(_s)} SELECT id, pos, prev_id, next_id FROM c")
    def ingest_step(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return ingest.ingest_step(on.stored, on.storm).links()


def _stormed(on: On, shape: str, frame: int, length: int, stored: chains.Chain | None = None, **options: int) -> chains.Chain:
    steps = storm.assign_steps(on.storm, storm.schedule(on.spark, shape, frame, on.storm), length)
    return ingest.ingest_storm(stored or on.stored, written(steps, "steps"), written, **options)


for _s, _tail in _each(("E64", "ORD5"), "E64"):

    @query(f"ingest_storm{_tail}", f"{S.chained(_s)} SELECT id, pos, prev_id, next_id FROM c")
    def ingest_storm(spark, sf_dir, s=_s):
        return _stormed(On(spark, sf_dir, s), "exp", 60, 15).links()


@query("ingest_adaptive", f"{S.chained('LIN6')} SELECT id, pos, prev_id, next_id FROM c")
def ingest_adaptive(spark, sf_dir):
    """A step into a chain whose large segments are cut by longer prefixes."""
    on = On(spark, sf_dir, "LIN6")
    return ingest.ingest_step(on.adaptive, on.storm).links()


@query("ingest_storm_adaptive", f"{S.chained('LIN6')} SELECT id, pos, prev_id, next_id FROM c")
def ingest_storm_adaptive(spark, sf_dir):
    """The same, step by step, with the layers of steps folded on the way."""
    on = On(spark, sf_dir, "LIN6")
    return _stormed(on, "normal", 60, 15, on.adaptive, fold_every=3).links()


@query("ingest_unseen_pk", f"{S.keyed('DOC27')} SELECT id, pk FROM r WHERE id % 5 = 4 AND pk NOT IN (SELECT pk FROM r WHERE id % 5 <> 4)")
def ingest_unseen_pk(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    return ingest.unseen(on.stored, ingest.key_step(on.storm, on.p)).select("id", "pk")


@query("ingest_empty", f"{S.chained('PAG5', 'id % 5 <> 4')} SELECT 'empty step' AS which, id, pos FROM c UNION ALL SELECT 'empty chain', id, CAST(row_number() OVER (ORDER BY vp, id) - 1 AS BIGINT) FROM r WHERE id % 5 = 4")
def ingest_empty(spark, sf_dir):
    on = On(spark, sf_dir, "PAG5")
    a = ingest.ingest_step(on.stored, on.storm.where("false")).links()
    b = ingest.ingest_step(chains.build(on.base.where("false"), on.p), on.storm).links()
    return a.select(F.lit("empty step").alias("which"), "id", "pos").unionByName(b.select(F.lit("empty chain").alias("which"), "id", "pos"))


@query("ingest_duplicates", f"{S.chained('DOC27')}, g AS (SELECT vp FROM c GROUP BY vp HAVING count(*) > 1) SELECT id, pos FROM c WHERE vp IN (SELECT vp FROM g)")
def ingest_duplicates(spark, sf_dir):
    """Equal vectors, some stored and some arriving twice, stand in the order of ids."""
    on = On(spark, sf_dir, "DOC27")
    done = ingest.ingest_step(on.stored, on.storm.unionByName(on.storm).unionByName(on.base.where("id % 3 = 0")))
    shared = done.nodes.groupBy("vp").agg(F.count("*").alias("n")).where("n > 1").select("vp")
    return done.positions().join(shared, "vp", "left_semi").select("id", "pos")


@query("ingest_one_pk", "SELECT CAST(o_orderkey AS BIGINT) AS id, CAST(row_number() OVER (ORDER BY CAST(o_custkey % 256 AS INTEGER), o_orderkey) - 1 AS BIGINT) AS pos FROM orders")
def ingest_one_pk(spark, sf_dir):
    desc = On(spark, sf_dir, "ORD5").desc.select("id", F.array(F.lit(7), F.col("v")[0]).alias("v"))
    base, arriving = base_and_storm(desc)
    return ingest.ingest_step(chains.build(base, [0, 1]), arriving).links().select("id", "pos")


REJECTS_SQL = f"""WITH d AS ({S.SETS['PAG5']}) SELECT id, CASE WHEN id % 7 = 0 THEN 'wrong length' WHEN id % 7 = 1 THEN 'no vector' WHEN id % 7 = 2 THEN 'missing component' ELSE 'sent again' END AS reason FROM d WHERE id % 7 IN (0, 1, 2, 3)"""


@query("ingest_rejects", REJECTS_SQL)
def ingest_rejects(spark, sf_dir):
    d = On(spark, sf_dir, "PAG5").desc
    kind = F.col("id") % 7
    broken = d.select("id", F.when(kind == 0, F.slice("v", 1, 2)).when(kind == 1, F.lit(None)).when(kind == 2, F.concat(F.array(F.lit(None).cast("int")), F.slice("v", 1, 4))).otherwise(F.col("v")).alias("v"))
    return accepted_and_rejected(broken.unionByName(d.where(kind == 3)), 5)[1].select("id", "reason")


@query("ingest_delta", f"""{S.chained('ORD5')}, b AS (SELECT id, lag(id) OVER o AS bp, lead(id) OVER o AS bn FROM r WHERE id % 5 <> 4 WINDOW o AS (ORDER BY vp, id))
SELECT c.id, CASE WHEN b.id IS NULL THEN 'new' ELSE 'moved' END AS op FROM c LEFT JOIN b USING (id) WHERE b.id IS NULL OR prev_id IS DISTINCT FROM bp OR next_id IS DISTINCT FROM bn""")
def ingest_delta(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    return ingest.delta(on.stored.links(), ingest.ingest_step(on.stored, on.storm).links())


@query("priority_drift", f"""{S.keyed('LIN6')}, o AS (SELECT dim, row_number() OVER (ORDER BY vc DESC, dim) - 1 AS old FROM vc), n AS (SELECT dim, row_number() OVER (ORDER BY vc DESC, dim) - 1 AS new FROM ({S.vc('storm')})), j AS (SELECT * FROM o JOIN n USING (dim)),
t AS (SELECT avg(CAST(sign((a.old - b.old) * (a.new - b.new)) AS DOUBLE)) AS tau FROM j a JOIN j b ON a.dim < b.dim)
SELECT count(*) FILTER (WHERE old <> new) AS moved, max(CASE WHEN new = 0 THEN old <> 0 END) AS first_changed, round((SELECT tau FROM t), 6) AS tau FROM j""")
def priority_drift(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    return priority.drift(on.p, priority.value_cardinality(on.storm)).withColumn("tau", F.round("tau", 6))


@query("search_locate", f"{S.chained('E64')} SELECT id AS qid, pos AS pos_q FROM c WHERE id % 5 = 4")
def search_locate(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return search.locate(on.kept, on.storm).select("qid", "pos_q")


@query("search_locate_unseen", _locate_sql("DOC27", ""))
def search_locate_unseen(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    return search.locate(on.stored, on.storm, indexed=False).select("qid", "pos_q")


@query("search_candidates", f"{S.searched('E64', 10, 10)} SELECT qid, id, pos, side FROM cand")
def search_candidates(spark, sf_dir):
    on = On(spark, sf_dir, "E64")
    return search.candidates(on.kept, search.locate(on.kept, on.asked()), 10).select("qid", "id", "pos", "side")


@query("search_distances", f"{S.searched('DOC27', 10, 10)} SELECT qid, id, dist FROM cand")
def search_distances(spark, sf_dir):
    on = On(spark, sf_dir, "DOC27")
    return search.distances(search.candidates(on.kept, search.locate(on.kept, on.asked()), 10))


@query("search_topk", f"{S.searched('ORD5', 20, 10)} SELECT * FROM topk")
def search_topk(spark, sf_dir):
    on = On(spark, sf_dir, "ORD5")
    return search.topk(search.distances(search.candidates(on.kept, search.locate(on.kept, on.asked()), 20)), 10)


for _s, _tail in _each(SMALL, "E64"):

    @query(f"search_knn{_tail}", f"{S.searched(_s, 40, 10)} SELECT * FROM topk")
    def search_knn(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        return search.search(on.kept, on.asked(), 40, 10)


for _metric in ("l1", "cosine"):

    @query(f"search_{_metric}", f"{S.searched('E64', 40, 10, _metric)} SELECT qid, rnk, id, dist FROM topk" if _metric == "l1" else f"{S.searched('E64', 40, 10, _metric)} SELECT qid, id, dist FROM cand")
    def search_metric(spark, sf_dir, metric=_metric):
        on = On(spark, sf_dir, "E64")
        if metric == "l1":
            return search.search(on.kept, on.asked(), 40, 10, metric)
        found = search.candidates(on.kept, search.locate(on.kept, on.asked()), 40)
        return search.distances(found, metric).withColumn("dist", F.round("dist", 6))


def _external_sql(table: str, qid: str) -> str:
    return f"""{S.chained('DOC27')}, x AS (SELECT {qid} AS qid, list_transform([length(text), {S.letters()}], lambda y: CAST(y AS INTEGER)) AS v FROM {table}),
xq AS (SELECT qid, list_transform(p.p, lambda y: v[y + 1]) AS qvp FROM x, p), loc AS (SELECT qid, any_value(qvp) AS qvp, count(c.id) AS pos_q FROM xq LEFT JOIN c ON c.vp < xq.qvp GROUP BY qid),
m AS (SELECT qid, c.id, {S.l2('qvp', 'c.vp')} AS dist FROM loc JOIN c ON c.pos >= pos_q - 20 AND c.pos < pos_q + 20)
SELECT * FROM (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS BIGINT) AS rnk, id, dist FROM m) WHERE rnk <= 5"""


for _name, _table, _qid in (("search_external", "benchmark", "item_id"), ("search_external_turns", "conversations", "conv_id * 1000 + turn")):

    @query(_name, _external_sql(_table, _qid))
    def search_external(spark, sf_dir, t=_table):
        on = On(spark, sf_dir, "DOC27")
        return search.search(on.kept, text_queries(spark, sf_dir, t), 20, 5, indexed=False)


for _s, _tail in _each(("E64", "DOC27"), "E64"):

    @query(f"search_after_storm{_tail}", f"{S.searched(_s, 20, 10)} SELECT * FROM topk")
    def search_after_storm(spark, sf_dir, s=_s):
        on = On(spark, sf_dir, s)
        done = ingest.ingest_step(on.stored, on.storm)
        done = chains.Chain(written(done.nodes, "nodes"), written(done.directory, "directory"), on.p)
        return search.search(done, on.asked(), 20, 10)


@query("search_adaptive", f"{S.searched('LIN6', 20, 10)} SELECT * FROM topk")
def search_adaptive(spark, sf_dir):
    """Search of a chain whose segments are of several lengths, after a storm over it."""
    on = On(spark, sf_dir, "LIN6")
    done = ingest.ingest_step(on.adaptive, on.storm)
    done = chains.replace(done, nodes=written(done.nodes, "nodes"), directory=written(done.directory, "directory"))
    return search.search(done, on.asked(), 20, 10)


@query("search_locate_adaptive", _locate_sql("LIN6", ""))
def search_locate_adaptive(spark, sf_dir):
    on = On(spark, sf_dir, "LIN6")
    return search.locate(on.adaptive, on.storm, indexed=False).select("qid", "pos_q")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count, order, build, ingest the storm, search the result."""
    on = On(spark, sf_dir, "E64")
    return search.search(ingest.ingest_step(on.stored, on.storm), on.asked(), 40, 10)
