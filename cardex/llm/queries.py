"""One registered query for each training-data operator, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, doubling, fuzzy_lines, mixing, near_dup, pseudo_lm, quality, repetition, suffix_dedup, toxicity
from .common import documents, held_out


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    scored = toxicity.score(docs, toxicity.train(docs, _labels(spark, sf_dir)))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_active")


def op2_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = repetition.judge(documents(spark, sf_dir))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "covered_words", (F.col("longest_repeat") > 60).alias("too_long"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    scored = quality.score(docs, quality.train(docs, _labels(spark, sf_dir)))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op4_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return pseudo_lm.score(docs, pseudo_lm.train(docs, words=True))


def op5_doubling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return doubling.remove(documents(spark, sf_dir), window=35)


def op7_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove(documents(spark, sf_dir), window=400)


def op6_fuzzy_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fuzzy_lines.digest(documents(spark, sf_dir), whole=True)


def op8_superminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_dup.find(documents(spark, sf_dir), width=3, percent=85)
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.find(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "contaminated", "item_ids")


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(documents(spark, sf_dir)).documents


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_repetition": op2_repetition,
    "op3_quality": op3_quality,
    "op4_pseudo_likelihood": op4_pseudo_likelihood,
    "op5_doubling": op5_doubling,
    "op7_suffix_array": op7_suffix_array,
    "op6_fuzzy_lines": op6_fuzzy_lines,
    "op8_superminhash": op8_superminhash,
    "op9_decontamination": op9_decontamination,
    "op10_mixing": op10_mixing,
}

#: Words, windows and lines of every text; the longest repeat is compared with a limit only, so a window of 61 words tells it.
OP2_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS w FROM d),
p AS (SELECT doc_id, w, len(w) AS n, unnest(range(1, len(w) + 1)) AS i FROM w),
g AS (
  SELECT doc_id, i, n,
    CASE WHEN i + 2 <= n THEN count(*) OVER (PARTITION BY doc_id, i + 2 <= n, array_to_string(w[i:i + 2], ' ')) ELSE 0 END AS c3,
    CASE WHEN i + 7 <= n THEN count(*) OVER (PARTITION BY doc_id, i + 7 <= n, array_to_string(w[i:i + 7], ' ')) ELSE 0 END AS c8,
    CASE WHEN i + 60 <= n THEN count(*) OVER (PARTITION BY doc_id, i + 60 <= n, md5(array_to_string(w[i:i + 60], ' '))) ELSE 0 END AS c61
  FROM p),
c AS (
  SELECT doc_id, i,
    max(c3) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) > 1 AS in3,
    max(c8) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) > 1 AS in8, c61
  FROM g),
r AS (SELECT doc_id, count(*) FILTER (WHERE in3) AS n3, count(*) FILTER (WHERE in8) AS n8, coalesce(bool_or(c61 > 1), false) AS too_long FROM c GROUP BY doc_id),
l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d),
k AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup FROM l WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id),
m AS (
  SELECT w.doc_id, CAST(len(w.w) AS BIGINT) AS n_words, CAST(length(array_to_string(w.w, '')) AS BIGINT) AS word_chars,
    CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, CAST(coalesce(k.n_dup, 0) AS BIGINT) AS n_dup_lines,
    CAST(coalesce(r.n3, 0) AS BIGINT) AS n_repeat_words, CAST(coalesce(r.n8, 0) AS BIGINT) AS covered_words, coalesce(r.too_long, false) AS too_long
  FROM w LEFT JOIN r USING (doc_id) LEFT JOIN k USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND covered_words <= 0.4 * n_words AND NOT too_long AS kept, covered_words, too_long
FROM b
"""

OP5_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
p AS (SELECT r, w, unnest(range(1, len(w) + 1)) AS i FROM d),
g AS (SELECT r, i, w[i] AS word, CASE WHEN i + 34 <= len(w) THEN md5(array_to_string(w[i:i + 34], ' ')) END AS h FROM p),
c AS (SELECT r, i, word, CASE WHEN h IS NULL THEN 0 ELSE count(*) OVER (PARTITION BY h) END AS n FROM g),
k AS (SELECT r, i, word, max(n) OVER (PARTITION BY r ORDER BY i ROWS BETWEEN 34 PRECEDING AND CURRENT ROW) > 1 AS gone FROM c),
s AS (SELECT r, count(*) FILTER (WHERE gone) AS n, string_agg(word, ' ' ORDER BY i) FILTER (WHERE NOT gone) AS t FROM k GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN s USING (r)
"""

#: Bytes as pairs of hexadecimal digits; every 400-byte string is compared with all others.
OP7_SQL = r"""
WITH d AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
p AS (SELECT r, x, CAST(len(x) / 2 AS BIGINT) AS n, unnest(range(0, CAST(len(x) / 2 AS BIGINT))) AS i FROM d),
g AS (SELECT r, i, x[2 * i + 1:2 * i + 2] AS b, CASE WHEN i + 400 <= n THEN md5(x[2 * i + 1:2 * i + 800]) END AS h FROM p),
c AS (SELECT r, i, b, CASE WHEN h IS NULL THEN 0 ELSE count(*) OVER (PARTITION BY h) END AS k FROM g),
m AS (SELECT r, i, b, max(k) OVER (PARTITION BY r ORDER BY i ROWS BETWEEN 399 PRECEDING AND CURRENT ROW) > 1 AS gone FROM c),
e AS (SELECT *, gone AND NOT coalesce(lag(gone) OVER (PARTITION BY r ORDER BY i), false) AS opens FROM m),
s AS (SELECT r, count(*) FILTER (WHERE gone) AS n, count(*) FILTER (WHERE opens) AS k, string_agg(b, '' ORDER BY i) FILTER (WHERE NOT gone) AS t FROM e GROUP BY r)
SELECT doc_id, CAST(len(x) / 2 AS BIGINT) AS n_bytes, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, CAST(coalesce(k, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(t, ''))) AS kept_sha256
FROM d LEFT JOIN s USING (r)
"""

#: All pairs of documents that share a shingle, and everything reachable over the links.
OP8_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))) END AS s FROM d),
e AS MATERIALIZED (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM s),
l AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.x = b.x AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
t(x, y) AS (SELECT doc_id, doc_id FROM d UNION SELECT t.x, l.b FROM t JOIN l ON t.y = l.a)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, c.component_id, s.doc_id = c.component_id AS kept
FROM s JOIN (SELECT x, min(y) AS component_id FROM t GROUP BY x) c ON c.x = s.doc_id
"""

ORACLES: dict[str, str] = {"op2_repetition": OP2_SQL, "op5_doubling": OP5_SQL, "op7_suffix_array": OP7_SQL, "op8_superminhash": OP8_SQL}
