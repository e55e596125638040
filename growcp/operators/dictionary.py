"""Mode dictionaries: keys to dense ids that never change as modes grow."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.operators.ranks import numbered


def empty(spark) -> DataFrame:
    return spark.createDataFrame([], "key string, idx long, first_snap int")


def extend(known: DataFrame, keys: DataFrame, snap: int, column: str = "key") -> DataFrame:
    """``known`` plus the unseen keys, numbered from the old size on in key order.

    Keys are dealt out by ranges of the key itself and numbered from the ranges' counts, so no task sees more than
    its range, whatever the keys begin with.
    """
    fresh = keys.select(F.col(column).cast("string").alias("key")).where("key is not null").distinct().join(known.select("key"), "key", "left_anti")
    size = known.agg(F.coalesce(F.max("idx") + 1, F.lit(0))).first()[0]
    added = numbered(fresh, ["key"]).select("key", (F.col("rank") + size).alias("idx"), F.lit(snap).cast("int").alias("first_snap"))
    return known.unionByName(added)


def encode(df: DataFrame, known: DataFrame, column: str, to: str) -> DataFrame:
    """``df`` with the key column's id as ``to``."""
    return df.join(known.select(F.col("key").alias(column), F.col("idx").alias(to)), column)
