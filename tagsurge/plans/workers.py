"""Python workers of the few steps that need them."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession

_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def let_workers_import(spark: SparkSession) -> None:
    """Workers started from now on find the package where the driver has it; on a cluster install it there."""
    env = spark.sparkContext.environment
    known = env.get("PYTHONPATH", os.environ.get("PYTHONPATH", ""))
    if _ROOT not in known.split(":"):
        env["PYTHONPATH"] = f"{_ROOT}:{known}" if known else _ROOT
