"""DuckDB statements in the plain form: one global window, brute-force joins; nothing of the engine's two-level plans."""

from __future__ import annotations

LETTERS = "abcdefghijklmnopqrstuvwxyz"


def counted(text: str, a: str, b: str | None = None) -> str:
    inner = f"replace({text}, '{a}', '')"
    return f"length({text}) - length({f'''replace({inner}, '{b}', '')''' if b else inner})"


def letters(text: str = "text") -> str:
    return ", ".join(counted(text, c, c.upper()) for c in LETTERS)


DAYS = "date_diff('day', DATE '1995-01-01', CAST({} AS DATE))"

SETS = {
    **{name: f"SELECT vec_id AS id, list_transform(embedding, lambda x: CAST(floor((CAST(x AS DOUBLE) + 1.0) * {levels / 2}) AS INTEGER)) AS v FROM embeddings" for name, levels in (("E64", 256), ("E64c64", 64), ("E64c16", 16))},
    "DOC27": f"SELECT doc_id AS id, list_transform([n_chars, {letters()}], lambda x: CAST(x AS INTEGER)) AS v FROM documents",
    "DOC26": f"SELECT doc_id AS id, list_transform([{letters()}], lambda x: CAST(x AS INTEGER)) AS v FROM documents",
    "ORD5": f"SELECT o_orderkey AS id, [CAST(o_custkey % 256 AS INTEGER), CAST(floor(o_totalprice / 1000) AS INTEGER), CAST({DAYS.format('o_orderdate')} AS INTEGER), CAST(substr(o_orderpriority, 1, 1) AS INTEGER), CAST(ascii(o_orderstatus) AS INTEGER)] AS v FROM orders",
    "LIN6": "SELECT CAST('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT), strftime(l_shipdate, '%Y-%m-%d'))), 1, 15) AS BIGINT) AS id, "
    f"list_transform([l_quantity, round(l_discount * 100), round(l_tax * 100), l_linenumber, floor(l_extendedprice / 100), {DAYS.format('l_shipdate')}], lambda x: CAST(x AS INTEGER)) AS v FROM lineitem",
    "PAG5": f"SELECT page_id AS id, list_transform([length(html), {counted('html', '<')}, {counted('html', '/')}, {counted('html', ' ')}, length(url)], lambda x: CAST(x AS INTEGER)) AS v FROM pages",
}

ORDER_RULES = {"vc_desc": "vc DESC, dim", "vc_asc": "vc, dim", "identity": "dim", "hash": "md5(CAST(dim AS VARCHAR)), dim"}


def vc(rows: str = "base") -> str:
    return f"SELECT dim, CAST(count(DISTINCT val) AS BIGINT) AS vc FROM (SELECT unnest(v) AS val, CAST(generate_subscripts(v, 1) - 1 AS INTEGER) AS dim FROM {rows}) GROUP BY dim"


def keyed(name: str, rule: str = "vc_desc") -> str:
    """CTEs d, base, storm, vc, p (one list), r (id, vp, pk)."""
    return f"""WITH d AS MATERIALIZED ({SETS[name]}), base AS (SELECT * FROM d WHERE id % 5 <> 4), storm AS (SELECT * FROM d WHERE id % 5 = 4),
vc AS ({vc()}), p AS (SELECT list(dim ORDER BY {ORDER_RULES[rule]}) AS p FROM vc),
r AS MATERIALIZED (SELECT id, list_transform(p.p, lambda x: v[x + 1]) AS vp, v[p.p[1] + 1] AS pk FROM d, p)"""


def chained(name: str, rows: str = "true", rule: str = "vc_desc") -> str:
    """The CTEs of ``keyed`` and c (id, vp, pk, pos, prev_id, next_id) over the rows that fulfil a condition."""
    return f"""{keyed(name, rule)},
c AS MATERIALIZED (SELECT id, vp, pk, CAST(row_number() OVER o - 1 AS BIGINT) AS pos, lag(id) OVER o AS prev_id, lead(id) OVER o AS next_id FROM r WHERE {rows} WINDOW o AS (ORDER BY vp, id))"""


def l2(a: str, b: str) -> str:
    return f"CAST(list_sum(list_transform(range(1, len({a}) + 1), lambda i: CAST({a}[i] - {b}[i] AS BIGINT) * ({a}[i] - {b}[i]))) AS BIGINT)"


def l1(a: str, b: str) -> str:
    return f"CAST(list_sum(list_transform(range(1, len({a}) + 1), lambda i: abs(CAST({a}[i] - {b}[i] AS BIGINT)))) AS BIGINT)"


def cosine(a: str, b: str) -> str:
    dot = lambda x, y: f"CAST(list_sum(list_transform(range(1, len({x}) + 1), lambda i: CAST({x}[i] AS BIGINT) * {y}[i])) AS DOUBLE)"
    return f"round(1.0 - {dot(a, b)} / (sqrt({dot(a, a)}) * sqrt({dot(b, b)})), 6)"


def searched(name: str, w: int, k: int, metric: str = "l2", rule: str = "vc_desc") -> str:
    """CTEs of ``chained`` and q, cand, dist, top (qid, rnk, id, dist) for rows with ids divisible by 100 as queries."""
    measure = {"l2": l2, "l1": l1, "cosine": cosine}[metric]("q.vp", "c.vp")
    return f"""{chained(name, rule=rule)},
q AS (SELECT * FROM c WHERE id % 100 = 0),
cand AS (SELECT q.id AS qid, c.id, c.pos, CASE WHEN c.pos < q.pos THEN 'before' ELSE 'after' END AS side, {measure} AS dist FROM q JOIN c ON c.pos BETWEEN q.pos - {w} AND q.pos + {w} AND c.id <> q.id),
topk AS (SELECT * FROM (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS BIGINT) AS rnk, id, dist FROM cand) WHERE rnk <= {k}),
exact AS (SELECT * FROM (SELECT q.id AS qid, c.id, CAST(row_number() OVER (PARTITION BY q.id ORDER BY {measure}, c.id) AS BIGINT) AS rnk, {measure} AS dist FROM q JOIN c ON c.id <> q.id) WHERE rnk <= {k})"""


WEIGHTS = {
    "log": "ln(t + 2.0)",
    "random": "0.4 + 1.2 * CAST(((CAST(t AS BIGINT) + 1) * 2654435761) % 1000003 AS DOUBLE) / 1000003.0",
    "exp": "exp(-4.0 * (t + 0.5) / CAST({T} AS DOUBLE))",
    "normal": "exp(-(((t + 0.5) / CAST({T} AS DOUBLE) - 0.5) * ((t + 0.5) / CAST({T} AS DOUBLE) - 0.5)) / CAST(0.01805 AS DOUBLE))",
}


#: Rows of the storm of orders.
ORDER_STORM = "(SELECT count(*) FROM orders WHERE o_orderkey % 5 = 4)"


def schedule(shape: str, frame: int, size: str) -> str:
    """sec, n, upto for a storm of ``size`` (an SQL number)."""
    w = WEIGHTS[shape].format(T=frame)
    return f"""SELECT CAST(t AS INTEGER) AS sec, CAST(u - coalesce(lag(u) OVER (ORDER BY t), 0) AS BIGINT) AS n, CAST(u AS BIGINT) AS upto FROM (
SELECT t, floor(round({size} * (sum(w) OVER (ORDER BY t)) / (sum(w) OVER ()), 6)) AS u FROM (SELECT t, CAST({w} AS DOUBLE) AS w FROM range({frame}) x(t)))"""


def stepped(name: str, shape: str, frame: int, length: int = 1) -> str:
    """CTEs of ``keyed`` with s (sec, n, upto) and st (id, vp, pk, sec, step) of the storm rows."""
    return f"""{keyed(name)},
s AS ({schedule(shape, frame, '(SELECT count(*) FROM storm)')}),
k AS (SELECT *, row_number() OVER (ORDER BY id) - 1 AS k FROM r WHERE id % 5 = 4),
st AS MATERIALIZED (SELECT id, vp, pk, sec, CAST(floor(sec / {length}) AS INTEGER) AS step FROM k JOIN s ON k.k >= s.upto - s.n AND k.k < s.upto)"""


def costed(name: str, d: int, m: int, shape: str, frame: int, length: int = 1) -> str:
    """CTEs of ``stepped`` with seen (per arrival), seqc, per (phase terms of each step)."""
    return f"""{stepped(name, shape, frame, length)},
b AS (SELECT pk, count(*) AS stored FROM r WHERE id % 5 <> 4 GROUP BY pk),
seen AS (SELECT st.*, coalesce(b.stored, 0) + row_number() OVER (PARTITION BY st.pk ORDER BY st.id) - 1 AS v FROM st LEFT JOIN b USING (pk)),
seqc AS (SELECT round(sum(CASE WHEN v > 1 THEN v * log2(CAST(v AS DOUBLE)) ELSE 0.0 END + {d}), 4) AS cost, count(*) AS n_rows FROM seen),
g AS (SELECT step, pk, count(*) AS x FROM st GROUP BY step, pk),
h AS (SELECT g.*, coalesce(sum(x) OVER (PARTITION BY pk ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + coalesce(b.stored, 0) AS v FROM g LEFT JOIN b USING (pk)),
per AS (SELECT step, CAST(sum(x) AS BIGINT) AS x, count(*) AS n_keys, CAST(sum(v) AS BIGINT) AS stored, sum(x) * {d} / CAST({m} AS DOUBLE) AS map1, CAST(sum(x) AS DOUBLE) AS combine, sum(v) / CAST({m} AS DOUBLE) AS map2, CAST({m} AS DOUBLE) AS reduce FROM h GROUP BY step),
per2 AS (SELECT *, map1 + combine + map2 + reduce AS total FROM per)"""
