"""Connected components of a link table; nothing is gathered on the driver.

One task works through links of at most ``ONE_TASK`` * ``NODES`` nodes, ``ONE_TASK`` links at a time, which bounds its
memory; anything larger goes through alternating star contractions, in rounds, of which only the last one's table stays.
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.session import drop_staged, ship_package, stage

MOST_ROUNDS = 60
#: Links that one task works through at a time (16 bytes each, some ten times that while it does).
ONE_TASK = 1_000_000
#: Nodes that one task holds, as a multiple of those links.
NODES = 3


def merge_labels(count: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest index of each index's component under links a - b."""
    label = np.arange(count)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        while not np.array_equal(jump := new[new], new):
            new = jump
        if (new == label).all():
            return label
        label = new


def _stars(batches, most):
    """(node, root) of all nodes of the links, of which ``most`` are held at a time beside the nodes seen so far."""
    held, waiting, keys = [], 0, None

    def fold():
        a, b = (np.concatenate(x) for x in zip(*held))
        keys, index = np.unique(np.concatenate([a, b]), return_inverse=True)
        return keys, keys[merge_labels(len(keys), index[: len(a)], index[len(a) :])]

    for batch in batches:
        if batch.num_rows:
            held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
            waiting += batch.num_rows
        if waiting > most:
            keys, root = fold()
            held, waiting = [(keys, root)], 0
    if waiting:
        keys, root = fold()
    if keys is not None:
        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(root)], names=["node", "root"])


def _fits(held: DataFrame) -> bool:
    """Whether one task can hold the links or, after them, their nodes."""
    if held.count() <= ONE_TASK:
        return True
    return ONE_TASK > 0 and sum(held.agg(F.approx_count_distinct("a"), F.approx_count_distinct("b")).first()) <= NODES * ONE_TASK


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for each node that has a link to another; root is the smallest node of its component.

    A round points every node's larger neighbours at its smallest neighbour, then every node's smaller
    neighbours likewise. Minima are taken by partial aggregation and joined back, so a node with very many
    links is never gathered whole.
    """
    ship_package(links.sparkSession)
    pairs = links.where(F.col(a) != F.col(b)).select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b"))
    held = stage(pairs, "links")  # no second Python worker in the tasks that make the links
    if _fits(held):
        found = stage(held.coalesce(1).mapInArrow(partial(_stars, most=ONE_TASK), "node long, root long"), "components")
        drop_staged(held)
        return found
    edges = stage(held.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    drop_staged(held)
    mark = _mark(edges)
    for k in range(MOST_ROUNDS):
        if not mark[0]:
            break
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("at"), F.least("u", "m").alias("m"))
        large = both.join(low, F.col("u") == F.col("at")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "at")
        small = large.join(least, F.col("u") == F.col("at")).select(F.explode(F.array(F.struct(F.col("u").alias("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        used, edges = edges, stage(small, f"edges{k}")
        drop_staged(used)
        now = _mark(edges)
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _mark(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
    return r[0], r[1]
