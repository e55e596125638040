"""Numbering rows in an order without bringing a group, or the whole table, to one task."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from growcp.session import stage

#: Rows that one task puts in order.
ORDERED_ROWS = 1_000_000


def numbered(df: DataFrame, order: list[str], by: list[str] | None = None, name: str = "rank") -> DataFrame:
    """Adds the place of each row, from 0, in the order of ``order`` (which tells rows apart), within ``by`` or over all.

    Rows are dealt out by ranges of (by, order) and kept, so a group of any size lies in as many ranges as it needs;
    rows are numbered within (by, range), and what the ranges before hold of a group is added from their counts.
    """
    by = by or []
    parts = max(1, -(-df.count() // ORDERED_ROWS))
    kept = stage(df.repartitionByRange(parts, *by, *order).withColumn("range", F.spark_partition_id()), "ordered")
    before = Window.partitionBy(*by).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)  # a row a range and group
    skip = kept.groupBy(*by, "range").agg(F.count(F.lit(1)).alias("held")).withColumn("skip", F.coalesce(F.sum("held").over(before), F.lit(0))).drop("held")
    inside = Window.partitionBy(*by, "range").orderBy(*order)
    return kept.withColumn("inside", F.row_number().over(inside) - 1).join(skip, [*by, "range"]).withColumn(name, F.col("skip") + F.col("inside")).drop("range", "skip", "inside")
