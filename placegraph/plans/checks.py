"""What a physical plan holds: for tests that guard against slow joins and wide scans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def has_all_pairs(df: DataFrame) -> bool:
    """Whether the plan has a cartesian product or a nested loop over more than one row."""
    return bool(re.search(r"CartesianProduct|BroadcastNestedLoopJoin", physical(df)))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|Round|Single)", physical(df)))


def read_columns(df: DataFrame) -> list[set[str]]:
    """Columns that each file scan reads."""
    return [{c.split(":")[0] for c in m.split(",") if c} for m in re.findall(r"ReadSchema: struct<([^>]*)>", physical(df))]


def pushed_filters(df: DataFrame) -> list[str]:
    return [m for m in re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df)) if m]
