"""Reading plans: what may not stand in the plan of an operator that has to scale."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def explained(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def nodes(df: DataFrame) -> list[str]:
    """Names of the physical operators."""
    return re.findall(r"^\(\d+\) ([A-Za-z]+)", explained(df), flags=re.M)


def forbidden(df: DataFrame) -> list[str]:
    """Operators that emit all pairs."""
    return [n for n in nodes(df) if n in ("BroadcastNestedLoopJoin", "CartesianProduct")]


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", explained(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", explained(df))


def exchanges(df: DataFrame) -> list[str]:
    """Partitionings of the shuffles."""
    return re.findall(r"Arguments: ((?:hash|range)partitioning[^\n]*|SinglePartition[^\n]*)", explained(df))
