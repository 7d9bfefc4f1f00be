"""All registered queries of the engine and the SQL that checks them."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered already")
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


for _part in ("detector_queries", "burst_queries", "measure_queries", "surface_queries"):
    importlib.import_module(f"tagsurge.operators.{_part}")
importlib.import_module("tagsurge.streaming.stream_queries")
