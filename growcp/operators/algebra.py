"""The small dense side: products of factor matrices, row solutions and the loss, on R x R arrays."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.operators.kernels import names, rank_of

#: Singular values under this share of the largest, times R, count as zero.
CUTOFF = 1e-12


def pinv(a: np.ndarray) -> np.ndarray:
    return np.linalg.pinv(a, rcond=CUTOFF * max(a.shape), hermitian=True)


@dataclass
class Products:
    """Per mode: retained, fresh, cross (previous with retained) and previous products."""

    retained: dict[int, np.ndarray] = field(default_factory=dict)
    fresh: dict[int, np.ndarray] = field(default_factory=dict)
    cross: dict[int, np.ndarray] = field(default_factory=dict)
    previous: dict[int, np.ndarray] = field(default_factory=dict)

    def set_mode(self, n: int, rows: np.ndarray, prev: np.ndarray) -> None:
        old = rows[: len(prev)]
        self.retained[n], self.fresh[n] = old.T @ old, rows[len(prev) :].T @ rows[len(prev) :]
        self.cross[n] = prev.T @ old
        self.previous.setdefault(n, prev.T @ prev)

    def had(self, which: str, without: int | None = None) -> np.ndarray:
        pick = {"all": lambda n: self.retained[n] + self.fresh[n]}.get(which, lambda n: getattr(self, which)[n])
        return reduce(np.multiply, (pick(n) for n in self.retained if n != without))

    def retained_solver(self, n: int, mu: float) -> tuple[np.ndarray, np.ndarray]:
        """(P, S): a retained row is (previous row @ P + kernel row) @ S."""
        old = self.had("retained", n)
        return mu * self.had("cross", n), pinv(self.had("all", n) - (1 - mu) * old)

    def fresh_solver(self, n: int) -> np.ndarray:
        return pinv(self.had("all", n))

    def loss_old_box(self, mu: float) -> float:
        """Squared norms of Kruskal tensors are sums of entries of the products' entrywise product."""
        return float(mu * (self.had("previous").sum() + self.had("retained").sum() - 2 * self.had("cross").sum()))

    def loss_complement(self, norm_sq: float, inner: float) -> float:
        return float(norm_sq + self.had("all").sum() - self.had("retained").sum() - 2 * inner)

    def model_norm_of_block(self, sub: int) -> float:
        return float(reduce(np.multiply, (self.fresh[n] if sub >> (n - 1) & 1 else self.retained[n] for n in self.retained)).sum())

    def model_norm(self) -> float:
        return float(self.had("all").sum())


def project(rows: DataFrame, letters: list[str], by: np.ndarray) -> list:
    """Columns f0.. of row vectors times a matrix whose entries are literals."""
    return [reduce(lambda a, b: a + b, (F.col(c) * F.lit(float(by[k, r])) for k, c in enumerate(letters))).alias(f"f{r}") for r in range(by.shape[1])]


def update_retained(prev: DataFrame, m: DataFrame, products: Products, n: int, mu: float) -> DataFrame:
    """Retained rows; rows without new cells keep the term of the previous factors."""
    rank = rank_of(prev)
    weigh, solve = products.retained_solver(n, mu)
    both = prev.join(m, "idx", "left").select("idx", *names(rank), *(F.coalesce(f"m{r}", F.lit(0.0)).alias(f"m{r}") for r in range(rank)))
    stacked = np.concatenate([weigh @ solve, solve])
    return both.select("idx", *project(both, names(rank) + names(rank, "m"), stacked))


def update_fresh(indices: DataFrame, m: DataFrame, products: Products, n: int) -> DataFrame:
    """Fresh rows of the given indices; those without cells become zero."""
    solve = products.fresh_solver(n)
    rank = solve.shape[0]
    both = indices.select("idx").join(m, "idx", "left").select("idx", *(F.coalesce(f"m{r}", F.lit(0.0)).alias(f"m{r}") for r in range(rank)))
    return both.select("idx", *project(both, names(rank, "m"), solve))
