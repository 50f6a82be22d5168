"""Descriptor sets ``(id long, v array<int>)`` on the given tables, the base and storm split, and malformed rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LETTERS = "abcdefghijklmnopqrstuvwxyz"
EPOCH = "1995-01-01"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quantised(embedding: Column, levels: int = 256) -> Column:
    """Levels of components in [-1, 1]; raw floats are all distinct and carry no order of dimensions."""
    return F.transform(embedding, lambda x: F.floor((x.cast("double") + 1.0) * (levels / 2)).cast("int"))


def letters(text: Column | str) -> list[Column]:
    text = F.col(text) if isinstance(text, str) else text
    bare = lambda c: F.replace(F.replace(text, F.lit(c), F.lit("")), F.lit(c.upper()), F.lit(""))
    return [(F.length(text) - F.length(bare(c))).cast("int") for c in LETTERS]


def _counted(text: str, part: str) -> Column:
    return (F.length(text) - F.length(F.replace(F.col(text), F.lit(part), F.lit("")))).cast("int")


def _ints(*columns: Column) -> Column:
    return F.array(*[c.cast("int") for c in columns])


def days(when: Column | str) -> Column:
    return F.datediff(F.to_date(when), F.lit(EPOCH).cast("date"))


def line_id() -> Column:
    parts = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long"), F.date_format("l_shipdate", "yyyy-MM-dd")]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[F.col(p).cast("string") if isinstance(p, str) else p.cast("string") for p in parts])), 1, 15), 16, 10).cast("long")


def descriptors(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of E64, E64c64, E64c16, DOC27, DOC26, ORD5, LIN6, PAG5."""
    read = lambda t: table(spark, sf_dir, t)
    if name.startswith("E64"):
        levels = {"E64": 256, "E64c64": 64, "E64c16": 16}[name]
        return read("embeddings").select(F.col("vec_id").alias("id"), quantised(F.col("embedding"), levels).alias("v"))
    if name in ("DOC27", "DOC26"):
        first = [F.col("n_chars").cast("int")] if name == "DOC27" else []
        return read("documents").select(F.col("doc_id").alias("id"), F.array(*first, *letters("text")).alias("v"))
    if name == "ORD5":
        parts = [F.col("o_custkey") % 256, F.floor(F.col("o_totalprice") / 1000), days("o_orderdate"), F.substring("o_orderpriority", 1, 1), F.ascii("o_orderstatus")]
        return read("orders").select(F.col("o_orderkey").alias("id"), _ints(*parts).alias("v"))
    if name == "LIN6":
        parts = [F.col("l_quantity"), F.round(F.col("l_discount") * 100), F.round(F.col("l_tax") * 100), F.col("l_linenumber"), F.floor(F.col("l_extendedprice") / 100), days("l_shipdate")]
        return read("lineitem").select(line_id().alias("id"), _ints(*parts).alias("v"))
    if name == "PAG5":
        return read("pages").select(F.col("page_id").alias("id"), _ints(F.length("html"), _counted("html", "<"), _counted("html", "/"), _counted("html", " "), F.length("url")).alias("v"))
    raise ValueError(f"no descriptor set {name}")


def text_queries(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Queries from outside the index, as DOC27: ``benchmark`` or ``conversations``."""
    t = table(spark, sf_dir, name)
    qid = F.col("item_id") if name == "benchmark" else F.col("conv_id") * 1000 + F.col("turn")
    return t.select(qid.cast("long").alias("id"), F.array(F.length("text").cast("int"), *letters("text")).alias("v"))


def is_storm(id_: Column | str = "id") -> Column:
    return (F.col(id_) if isinstance(id_, str) else id_) % 5 == 4


def base_and_storm(desc: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Four fifths that are indexed beforehand, one fifth that arrives."""
    return desc.where(~is_storm()), desc.where(is_storm())


def accepted_and_rejected(desc: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """Rows fit for the index, and the others with a ``reason``; of several rows with one id the first by vector stays."""
    reason = (
        F.when(F.col("id").isNull(), "no id")
        .when(F.col("v").isNull(), "no vector")
        .when(F.size("v") != width, "wrong length")
        .when(F.exists("v", lambda x: x.isNull()), "missing component")
    )
    judged = desc.select("id", "v", reason.alias("reason"))
    good = judged.where("reason IS NULL").groupBy("id").agg(F.min("v").alias("v"), F.count("*").alias("n"))
    sent_again = good.where("n > 1").select("id", "v", F.lit("sent again").alias("reason"))
    return good.select("id", "v"), judged.where("reason IS NOT NULL").unionByName(sent_again)
