"""Looks at plans, and names graphs for SQL."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from ..model import PropertyGraph


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString(mode))


def count_exchanges(df: DataFrame) -> int:
    """Shuffles of the physical plan; reused ones count once."""
    return len(re.findall(r"^\(\d+\) Exchange\b", plan_text(df), re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*?)\]", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<(.*?)>", plan_text(df))


def register(spark: SparkSession, g: PropertyGraph, name: str) -> None:
    """The views `name`_vertices and `name`_edges."""
    g.vertices.createOrReplaceTempView(f"{name}_vertices")
    g.edges.createOrReplaceTempView(f"{name}_edges")
