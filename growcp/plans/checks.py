"""What a physical plan does: for choosing strategies and for tests of plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from growcp.operators.kernels import choose_strategy

__all__ = ["choose_strategy", "count", "exchanges_above_cache", "executed", "partition_filters", "pushed_filters", "read_columns"]


def executed(df: DataFrame) -> str:
    """The physical plan as text (before adaptive changes unless it has run)."""
    return df._jdf.queryExecution().executedPlan().toString()


def count(df: DataFrame, node: str) -> int:
    return len(re.findall(rf"(?<![A-Za-z]){node}\b", executed(df)))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*?)\]", executed(df))


def partition_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PartitionFilters: \[(.*?)\]", executed(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<(.*?)>", executed(df))


def exchanges_above_cache(df: DataFrame) -> int:
    """Shuffles by cell or block between the cached tensor, the first leaf of the plan, and the result."""
    path = executed(df).split("InMemoryTableScan", 1)[0]
    return len(re.findall(r"Exchange hashpartitioning\((?:cell|block)", path))
