"""Coordinate tensors: one row per non-zero cell, index columns ``i1..iN`` (long, from 0) and a value ``v``."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

AGGREGATES = {"sum": F.sum, "avg": F.avg, "max": F.max, "count": F.count, "last": F.last}


def index(n: int) -> str:
    """Name of the index column of mode n, counted from 1."""
    return f"i{n}"


def order_of(coo: DataFrame) -> int:
    return sum(1 for c in coo.columns if c[:1] == "i" and c[1:].isdigit())


def modes(coo: DataFrame) -> list[str]:
    return [index(n) for n in range(1, order_of(coo) + 1)]


def from_table(df: DataFrame, keys: list[Column], value: Column, agg: str = "sum") -> DataFrame:
    """Coordinate tensor of a fact table: facts of one cell are aggregated, zeros and null values are not stored.

    A null key is an error of the caller; such rows are left out, as they name no cell.
    """
    named = df.select(*(k.cast("long").alias(index(n)) for n, k in enumerate(keys, 1)), value.cast("double").alias("x"))
    columns = [index(n) for n in range(1, len(keys) + 1)]
    present = reduce(lambda a, b: a & b, (F.col(c).isNotNull() for c in columns)) & F.col("x").isNotNull()
    return named.where(present).groupBy(*columns).agg(AGGREGATES[agg]("x").cast("double").alias("v")).where("v <> 0")


def shape_of(coo: DataFrame) -> tuple[int, ...]:
    """Mode sizes: one past the largest index used."""
    row = coo.agg(*(F.coalesce(F.max(c) + 1, F.lit(0)).alias(c) for c in modes(coo))).first()
    return tuple(int(x) for x in row)


def unfold(coo: DataFrame, n: int, shape: tuple[int, ...]) -> DataFrame:
    """Mode-n unfolding as (row, col, v); columns run with the lowest other mode fastest."""
    column, stride = F.lit(0).cast("decimal(38,0)"), 1
    for k, size in enumerate(shape, 1):
        if k != n:
            column = column + F.col(index(k)) * F.lit(stride).cast("decimal(38,0)")
            stride *= size
    return coo.select(F.col(index(n)).alias("row"), column.cast("decimal(38,0)" if stride >= 1 << 63 else "long").alias("col"), "v")


def norm_sq(coo: DataFrame) -> DataFrame:
    return coo.agg(F.sum(F.col("v") * F.col("v")).alias("norm_sq"))


def inside(shape: tuple[int, ...]) -> Column:
    """Whether a cell lies in the box of these sizes."""
    return reduce(lambda a, b: a & b, (F.col(index(n)) < int(s) for n, s in enumerate(shape, 1)))


def slice_of(coo: DataFrame, n: int, at: int) -> DataFrame:
    return coo.where(F.col(index(n)) == at)


def fiber_of(coo: DataFrame, n: int, fixed: dict[int, int]) -> DataFrame:
    """Cells along mode n with all other indices fixed."""
    cond = reduce(lambda a, b: a & b, (F.col(index(k)) == at for k, at in fixed.items()))
    return coo.where(cond).select(F.col(index(n)).alias("at"), "v")
