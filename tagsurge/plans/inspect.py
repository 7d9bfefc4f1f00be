"""What a physical plan holds, for tests and for looking at a query before a large run."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_nodes(df: DataFrame, name: str) -> int:
    return len(re.findall(rf"\b{re.escape(name)}\b", physical_plan(df)))


def summary(df: DataFrame) -> dict[str, int]:
    """How many exchanges, broadcasts, joins, windows and Python steps the plan has."""
    kinds = ("Exchange hashpartitioning", "Exchange SinglePartition", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "CartesianProduct", "BroadcastNestedLoopJoin", "WindowGroupLimit", "Window", "Generate", "MapInArrow", "FlatMapGroupsInPandas")
    plan = physical_plan(df)
    return {k: plan.count(k) for k in kinds if k in plan}


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical_plan(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", physical_plan(df))
