"""Accuracy and cost: fit, error, factor match, and the time, memory and network terms of a sweep."""

from __future__ import annotations

import itertools
import math
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.operators import kernels


def fit(norm_sq: float, model_norm_sq: float, inner: float) -> float:
    """1 - |X - Y| / |X|, over all cells."""
    return 1.0 - math.sqrt(max(norm_sq + model_norm_sq - 2 * inner, 0.0)) / math.sqrt(norm_sq) if norm_sq else 0.0


def fit_of(coo: DataFrame, model) -> float:
    spark = coo.sparkSession
    frames = model.frames(spark)
    norm = float(coo.agg(F.sum(F.col("v") ** 2)).first()[0] or 0.0)
    inner = float(kernels.inner_direct(coo, frames).first()[0])
    grams = [kernels.matrix(kernels.gram(f), model.rank) for f in frames.values()]
    return fit(norm, float(reduce(np.multiply, grams).sum()), inner)


def errors(predicted: DataFrame) -> DataFrame:
    """(rmse, mae) of y against v."""
    gap = F.col("v") - F.col("y")
    return predicted.agg(F.sqrt(F.avg(gap * gap)).alias("rmse"), F.avg(F.abs(gap)).alias("mae"))


def factor_match(found: list[np.ndarray], truth: list[np.ndarray]) -> float:
    """Mean over columns, best aligned, of the product over modes of absolute cosines (ranks up to 8)."""
    unit = lambda a: a / np.maximum(np.linalg.norm(a, axis=0), 1e-300)
    score = reduce(np.multiply, (np.abs(unit(a).T @ unit(b)) for a, b in zip(found, truth)))
    rank = score.shape[1]
    return max(sum(score[p[r], r] for r in range(rank)) for p in itertools.permutations(range(score.shape[0]), rank)) / rank


def time_terms(order: int, nnz: int, rank: int, old: int, grown: int, partitioner: str) -> dict[str, float]:
    """Operations of one sweep and of partitioning, term by term (sizes as means over modes)."""
    n = order
    return {
        "kernel": n * nnz * rank,
        "inverse": n * rank**3,
        "retained_rows": n * old * rank**2,
        "fresh_rows": n * grown * rank**2,
        "read_rows": n * (old + grown) * rank,
        "products": n * rank**2,
        "partition": n * (old if partitioner == "greedy" else old * math.log2(max(old, 2))),
    }


def memory_terms(order: int, nnz: int, rank: int, old: int, grown: int, workers: int) -> dict[str, float]:
    """Numbers held: non-zeros, broadcast products, and factor rows."""
    return {"tensor": nnz, "products": workers * order * rank**2, "retained": order * old * rank, "fresh": order * grown * rank}


def network_terms(order: int, nnz: int, rank: int, old: int, grown: int, workers: int) -> dict[str, float]:
    """Numbers sent: non-zeros to their blocks once, products to every worker, and factor rows to the blocks, each once
    (``replication`` tells how often it really is)."""
    return {"dealt": nnz, "products": workers * order * rank**2, "retained_rows": order * old * rank, "fresh_rows": order * grown * rank}


def shuffled_bytes(spark) -> int:
    """Shuffle bytes that this application's executors have written so far, from Spark's own status store."""
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty()
    executors = context.statusStore().executorList(False)
    return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def speed_up(seconds: dict[int, float]) -> dict[int, float]:
    """Seconds of the fewest workers over those of each number of workers."""
    base = seconds[min(seconds)]
    return {k: base / s for k, s in seconds.items()}
