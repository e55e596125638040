"""Growing sequences of tensors: snapshots, the old box, its complement and the blocks between."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from growcp.operators.kernels import packed
from growcp.operators.tensor import index, inside, modes

STEPS = (0.75, 0.80, 0.85, 0.90, 0.95, 1.0)


def cuts(shape: tuple[int, ...], fraction: float) -> tuple[int, ...]:
    return tuple(math.ceil(round(fraction * s, 9)) for s in shape)


def by_box_fraction(coo: DataFrame, shape: tuple[int, ...], fractions=STEPS) -> DataFrame:
    """Adds snap: the first step whose box, cut in every mode, holds the cell."""
    snap = F.lit(len(fractions) - 1)
    for t in reversed(range(len(fractions) - 1)):
        snap = F.when(inside(cuts(shape, fractions[t])), F.lit(t)).otherwise(snap)
    return coo.withColumn("snap", snap.cast("int"))


def by_mode_fraction(coo: DataFrame, n: int, size: int, fractions=STEPS) -> DataFrame:
    """Adds snap by one mode only: the setting in which a tensor grows along time alone."""
    snap = F.lit(len(fractions) - 1)
    for t in reversed(range(len(fractions) - 1)):
        snap = F.when(F.col(index(n)) < math.ceil(round(fractions[t] * size, 9)), F.lit(t)).otherwise(snap)
    return coo.withColumn("snap", snap.cast("int"))


def by_arrival(coo: DataFrame, arrived: Column, until: list) -> DataFrame:
    """Adds snap by when a cell arrived: the first step whose end (ascending, the last one open) it does not pass."""
    snap = F.lit(len(until))
    for t in reversed(range(len(until))):
        snap = F.when(arrived <= F.lit(until[t]), F.lit(t)).otherwise(snap)
    return coo.withColumn("snap", snap.cast("int"))


def at(seq: DataFrame, step: int) -> DataFrame:
    """The snapshot of a step: all that has arrived."""
    return seq.where(F.col("snap") <= step).drop("snap")


def arrived(seq: DataFrame, step: int) -> DataFrame:
    """What a step adds; with a store partitioned by ``snap`` only its files are read."""
    return seq.where(F.col("snap") == step).drop("snap")


def sub_mask(old_shape: tuple[int, ...]) -> Column:
    """Bit n-1 is set where the index of mode n lies beyond the old size."""
    mask = F.lit(0)
    for n, size in enumerate(old_shape, 1):
        mask = mask.bitwiseOR(F.when(F.col(index(n)) >= int(size), F.lit(1 << (n - 1))).otherwise(F.lit(0)))
    return mask


def label_subtensors(coo: DataFrame, old_shape: tuple[int, ...]) -> DataFrame:
    return coo.withColumn("sub", sub_mask(old_shape).cast("int"))


def relative_complement(coo: DataFrame, old_shape: tuple[int, ...]) -> DataFrame:
    """Cells outside the old box, with their block."""
    return label_subtensors(coo, old_shape).where("sub <> 0")


def complement_by_antijoin(coo: DataFrame, old: DataFrame) -> DataFrame:
    return coo.join(old.select(*modes(old)), modes(coo), "left_anti")


def check_nested(before: DataFrame, after: DataFrame, old_shape: tuple[int, ...]) -> DataFrame:
    """Cells of the old box that differ between snapshots: (i.., v_before, v_after)."""
    keys = modes(before)
    a, b = before.withColumnRenamed("v", "v_before"), after.where(inside(old_shape)).withColumnRenamed("v", "v_after")
    return a.join(b, keys, "full_outer").where(~F.col("v_before").eqNullSafe(F.col("v_after"))).select(*keys, "v_before", "v_after")


def growth(sizes: DataFrame) -> DataFrame:
    """(snap, size, grown): growth of a mode's size from step to step."""
    return sizes.withColumn("grown", F.col("size") - F.coalesce(F.lag("size").over(Window.orderBy("snap")), F.lit(0)))


class SnapshotSequence:
    """A tensor with ``snap`` and the sizes of each step."""

    def __init__(self, df: DataFrame, shapes: list[tuple[int, ...]]):
        self.df, self.shapes = df, shapes

    @classmethod
    def by_box(cls, coo: DataFrame, shape: tuple[int, ...], fractions=STEPS) -> "SnapshotSequence":
        return cls(by_box_fraction(coo, shape, fractions), [cuts(shape, f) for f in fractions])

    @classmethod
    def by_time(cls, coo: DataFrame, n: int, shape: tuple[int, ...], fractions=STEPS) -> "SnapshotSequence":
        sized = [tuple(math.ceil(round(f * s, 9)) if k == n else s for k, s in enumerate(shape, 1)) for f in fractions]
        return cls(by_mode_fraction(coo, n, shape[n - 1], fractions), sized)

    @classmethod
    def by_arrival(cls, coo: DataFrame, arrived: Column, until: list) -> "SnapshotSequence":
        """Steps by arrival, each with the box that its cells and the earlier ones fill."""
        seq = by_arrival(coo, arrived, until)
        keys = modes(coo)
        tops = {r.snap: [r[c] for c in keys] for r in seq.groupBy("snap").agg(*(F.max(c).alias(c) for c in keys)).collect()}
        shapes, size = [], [0] * len(keys)
        for t in range(len(until) + 1):
            size = [max(s, x + 1) for s, x in zip(size, tops.get(t, [-1] * len(keys)))]
            shapes.append(tuple(size))
        return cls(seq.select(*keys, "v", "snap"), shapes)

    def packed(self) -> "SnapshotSequence":
        """The same with the cells of each step packed as arrays, and held: rows become arrays once, not once a step."""
        df = packed(self.df.coalesce(self.df.sparkSession.sparkContext.defaultParallelism), "snap").persist()
        df.count()
        return SnapshotSequence(df, self.shapes)

    def at(self, step: int) -> DataFrame:
        return at(self.df, step)

    def arrived(self, step: int) -> DataFrame:
        return arrived(self.df, step)
