"""Looking at plans: what must and must not stand in them."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"^\(\d+\) (?:BroadcastExchange|Exchange)", physical(df), re.M))


def single_partition(df: DataFrame) -> bool:
    """Whether any stage gathers all rows in one task (top-k and global sums aside)."""
    return bool(re.search(r"SinglePartition, ENSURE_REQUIREMENTS.*\n(?:.*\n)*?.*Window", physical(df)))


def cartesian(df: DataFrame) -> bool:
    return "CartesianProduct" in physical(df)


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))


def read_columns(df: DataFrame) -> list[str]:
    return [c.split(":")[0] for found in re.findall(r"ReadSchema: struct<([^>]*)", physical(df)) for c in found.split(",") if c]
