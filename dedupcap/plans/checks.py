"""What a physical plan holds: used by tests to keep plans as they were meant."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|Single|Round)", text(df)))


def has_python(df: DataFrame) -> bool:
    return bool(re.search(r"Python|Pandas|Arrow", text(df)))


def cross_joins(df: DataFrame) -> int:
    return len(re.findall(r"CartesianProduct|BroadcastNestedLoopJoin", text(df)))


def pushed(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", text(df))
