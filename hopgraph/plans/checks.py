"""What a physical plan holds, for tests and reviews of plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    """The physical plan before it runs."""
    return df._jdf.queryExecution().executedPlan().toString()


def own_plan(df: DataFrame) -> str:
    """The physical plan without what made the cached tables that it reads."""
    kept, below = [], None
    for line in plan_text(df).split("\n"):
        depth = len(line) - len(line.lstrip(" :+-*"))
        if below is not None and depth > below:
            continue
        below = depth if "InMemoryRelation" in line else None
        kept.append(line)
    return "\n".join(kept)


def exchanges(df: DataFrame) -> list[str]:
    """The partitionings that the plan itself shuffles to."""
    return re.findall(r"Exchange (\w+partitioning\([^)]*\)|SinglePartition)", own_plan(df))


def single_task_windows(df: DataFrame) -> int:
    """Exchanges to one partition: each must carry rows that don't grow with the data."""
    return sum("SinglePartition" in x for x in exchanges(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", plan_text(df))
