"""Predictions as recommendations: the best unseen items of each user."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from growcp.operators.kernels import BROADCAST_BYTES, names, rank_of
from growcp.session import ship_package

#: Scores that a task holds at a time.
SCORES = 1 << 22


def _best(shared, rank: int, k: int):
    """For each user the best k items of the block, and as many more as the user has seen; ties to the smaller item."""

    def run(batches):
        item, rows = shared.value
        step = max(1, SCORES // max(len(item), 1))
        for batch in batches:
            user, seen = (batch.column(c).to_numpy() for c in ("user", "seen"))
            own = np.stack([batch.column(c).to_numpy() for c in names(rank)], axis=1)
            for a in range(0, len(user), step):
                scores = own[a : a + step] @ rows.T
                out = []
                for i, row in enumerate(scores):
                    take = min(len(item), k + int(seen[a + i]))
                    able = np.arange(len(item)) if take == len(item) else np.flatnonzero(row >= np.partition(row, -take)[-take])
                    able = able[np.lexsort((item[able], -row[able]))[:take]]
                    out.append((np.full(len(able), user[a + i]), item[able], row[able]))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out)], names=["user", "item", "score"])

    return run


def recommend(users: DataFrame, items: DataFrame, k: int, seen: DataFrame | None = None, context: DataFrame | None = None, block_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(user, item, score, rank): the k best items of each user by the factors' product, ties to the smaller item.

    users, items: factor tables; context: one factor row (say, of a month) or none; seen: (user, item) pairs to
    leave out. Items go to the users in blocks of ``block_bytes`` at most; a task keeps of a user and a block the k
    best and as many more as the user has seen, so what is shuffled grows with users and seen pairs, not with all
    pairs, and the seen ones are taken out afterwards.
    """
    spark, rank = users.sparkSession, rank_of(users)
    ship_package(spark)
    weight = np.ones(rank) if context is None else np.array(context.select(*names(rank)).first(), dtype=float)
    left = users.select(F.col("idx").alias("user"), *names(rank))
    if seen is None:
        left = left.withColumn("seen", F.lit(0).cast("long"))
    else:
        seen = seen.select("user", "item").distinct()
        counts = seen.groupBy(F.col("user").alias("of")).agg(F.count(F.lit(1)).alias("seen"))
        left = left.join(counts, F.col("user") == F.col("of"), "left").withColumn("seen", F.coalesce("seen", F.lit(0))).drop("of")
    rows = items.count()
    blocks = max(1, -(-rows * (rank + 1) * 8 // block_bytes))
    found = None
    for b in range(blocks):
        table = items.where(F.pmod("idx", F.lit(blocks)) == b).select("idx", *names(rank)).toArrow()
        shared = spark.sparkContext.broadcast((table.column("idx").to_numpy(), np.stack([table.column(c).to_numpy() for c in names(rank)], axis=1) * weight))
        one = left.mapInArrow(_best(shared, rank, k), "user long, item long, score double")
        found = one if found is None else found.union(one)
    if seen is not None:
        found = found.join(seen, ["user", "item"], "left_anti")
    place = F.row_number().over(Window.partitionBy("user").orderBy(F.desc("score"), "item"))
    return found.withColumn("rank", place).where(F.col("rank") <= k)
