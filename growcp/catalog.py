"""Registry of the engine's queries and their SQL oracles, and the flagship query."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from growcp.plans import relational_queries, stream_queries, tensor_queries  # noqa: F401
from growcp.plans.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "flagship"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One growth step of the incremental decomposition: (mode, idx, f0..)."""
    return tensor_queries.incremental_fit(spark, sf_dir)
