"""Vector expressions on array columns, and SQL functions, Python functions and table functions of the engine."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def hadamard(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x * y)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(hadamard(a, b), F.lit(0.0), lambda acc, x: acc + x)


def vector(rank: int, letter: str = "f") -> Column:
    """The columns f0.. as one array."""
    return F.array(*(F.col(f"{letter}{r}") for r in range(rank)))


def register(spark: SparkSession) -> None:
    """SQL functions ``vec_dot`` and ``vec_hadamard``, table functions ``unpack_factor``, ``grow_modes`` and ``greedy_ranges``; safe to repeat."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_hadamard(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN zip_with(a, b, (x, y) -> x * y)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0.0D, (acc, x) -> acc + x)")
    spark.udtf.register("unpack_factor", unpack_factor())
    spark.udtf.register("grow_modes", grow_modes())
    spark.udtf.register("greedy_ranges", greedy_ranges())


def unpack_factor():
    """Table function (idx, row) -> (idx, r, value)."""
    from pyspark.sql.functions import udtf

    class Unpack:
        def eval(self, idx: int, row: list):
            for r, x in enumerate(row):
                yield idx, r, x

    return udtf(Unpack, returnType="idx bigint, r int, value double")


def grow_modes():
    """Table function (old sizes, new sizes) -> (mode, lo, hi): the indices by which each mode grows."""
    from pyspark.sql.functions import udtf

    class Grow:
        def eval(self, old: list, new: list):
            for n, (lo, hi) in enumerate(zip(old, new), 1):
                if hi > lo:
                    yield n, lo, hi

    return udtf(Grow, returnType="mode int, lo bigint, hi bigint")


def greedy_ranges():
    """Table function (nnz of a mode's slices in order, p) -> (part, lo, hi, load): the greedy contiguous parts."""
    from pyspark.sql.functions import udtf

    class Ranges:
        def eval(self, nnz: list, p: int):
            from growcp.operators.partitioning import greedy

            found = greedy(nnz, p)
            for k, ((lo, hi), load) in enumerate(zip(found.ranges, found.loads.tolist())):
                yield k, lo, hi, load

    return udtf(Ranges, returnType="part int, lo bigint, hi bigint, load bigint")


def predict_udf():
    """Arrow-batched product sum of three factor rows."""

    @F.pandas_udf("double")
    def predict(a: pd.Series, b: pd.Series, c: pd.Series) -> pd.Series:
        return pd.Series((np.stack(a) * np.stack(b) * np.stack(c)).sum(axis=1) if len(a) else [], dtype=float)

    return predict


def gram_partials(rank: int):
    """Per task the sum of outer products of its rows, for ``mapInPandas``: (r, s, g)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros((rank, rank))
        for b in batches:
            x = b.to_numpy(dtype=float)
            total += x.T @ x
        r, s = np.meshgrid(np.arange(rank), np.arange(rank), indexing="ij")
        yield pd.DataFrame({"r": r.ravel(), "s": s.ravel(), "g": total.ravel()})

    return run
