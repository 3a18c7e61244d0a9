"""Reading Spark's own plans: what tests and the bench assert on."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def formatted(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def partition_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PartitionFilters: \[([^\n]*)\]", formatted(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\n]*)\]", formatted(df))


def read_schemas(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: ([^\n]*)", formatted(df))


def python_nodes(df: DataFrame) -> list[str]:
    return re.findall(r"\b(?:ArrowEvalPython|BatchEvalPython|MapInPandas|MapInArrow|FlatMapGroupsInPandas)\b", formatted(df))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"^\(\d+\) Exchange", formatted(df), re.MULTILINE))
