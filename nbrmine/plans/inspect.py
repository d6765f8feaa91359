"""Reading physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame) -> int:
    """Shuffles (not broadcasts) in the plan."""
    return len(re.findall(r"(?<!Broadcast)Exchange (?:hash|range|Single|Round)", physical(df)))


def has_cartesian(df: DataFrame) -> bool:
    return bool(re.search(r"CartesianProduct|BroadcastNestedLoopJoin", physical(df)))


def has_python(df: DataFrame) -> bool:
    return bool(re.search(r"Python|Pandas|Arrow", physical(df)))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", physical(df))
