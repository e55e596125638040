"""Joins whose rows may share few keys."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A key with more rows than this, and than a ``MOST_HOT``-th of all rows, is joined by broadcast.
HOT_ROWS = 256
#: Hot keys there can be at most, as their rows sum to no more than all rows.
MOST_HOT = 100_000


def spread_join(rows: DataFrame, known: DataFrame, on: str, count: str, total: int) -> DataFrame:
    """Inner join of ``rows`` with ``known``, which has each key once and in ``count`` how many rows have it.

    Rows of hot keys stay where they are and meet a broadcast of at most ``MOST_HOT`` rows; the others are joined
    as usual, so no task gets more rows of one key than ``HOT_ROWS`` or a ``MOST_HOT``-th of ``total``. ``known``
    should be staged: it is read several times.
    """
    hot = known.where(F.col(count) > max(HOT_ROWS, total // MOST_HOT))
    if not hot.limit(1).count():
        return rows.join(known, on)
    cold = known.where(F.col(count) <= max(HOT_ROWS, total // MOST_HOT))
    return rows.join(F.broadcast(hot), on).unionByName(rows.join(F.broadcast(hot.select(on)), on, "left_anti").join(cold, on))
