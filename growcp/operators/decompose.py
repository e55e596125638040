"""Distributed decomposition of a growing tensor: incremental from the previous factors, or static from scratch."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.operators import blocks, kernels, owners, partitioning
from growcp.operators.algebra import Products, update_fresh, update_retained
from growcp.operators.kernels import names
from growcp.operators.tensor import index, order_of
from growcp.session import drop_staged, runtime_setting, ship_package, stage

#: Bytes of all factors together up to which they are sent to tasks as arrays.
LOCAL_FACTOR_BYTES = kernels.BROADCAST_BYTES


@dataclass
class Model:
    shape: tuple[int, ...]
    rank: int
    factors: dict[int, np.ndarray | DataFrame]
    history: list[float] = field(default_factory=list)
    seconds: list[float] = field(default_factory=list)
    partition_seconds: float = 0.0
    nnz_read: int = 0
    loads: dict[int, np.ndarray] = field(default_factory=dict)
    task_loads: np.ndarray | None = None
    products: Products | None = None

    def frame(self, spark, n: int) -> DataFrame:
        f = self.factors[n]
        if isinstance(f, DataFrame):
            return owners.unpacked_rows(f, self.rank) if "rows" in f.columns else f
        import pandas as pd

        table = pd.DataFrame(f, columns=names(self.rank))
        table.insert(0, "idx", np.arange(len(f)))
        return spark.createDataFrame(table)

    def frames(self, spark) -> dict[int, DataFrame]:
        return {n: self.frame(spark, n) for n in self.factors}

    def array(self, n: int) -> np.ndarray:
        f = self.factors[n]
        if not isinstance(f, DataFrame):
            return np.asarray(f)
        return owners.gathered_rows(f if "rows" in f.columns else owners.packed_frame(f, self.rank), self.shape[n - 1], self.rank)

    def packed_rows(self, spark, n: int) -> DataFrame:
        """A factor as ``blocks.ROWS_FORM``."""
        f = self.factors[n]
        if isinstance(f, DataFrame):
            return f if "rows" in f.columns else stage(owners.packed_frame(f, self.rank), f"mode{n}")
        rows = np.asarray(f, dtype=np.float64)
        form = pa.schema([("idx", pa.binary()), ("rows", pa.binary())])
        return spark.createDataFrame(pa.Table.from_batches(list(blocks.packed_rows(np.arange(len(rows)), rows)), form))

    def release(self) -> None:
        """Let go of the factors; shape, history and loads stay."""
        for f in self.factors.values():
            if isinstance(f, DataFrame):
                drop_staged(f)
        self.factors = {}

    def rows(self, spark) -> DataFrame:
        """(mode, idx, f0..)."""
        out = None
        for n in sorted(self.factors):
            one = self.frame(spark, n).select(F.lit(n).alias("mode"), "idx", *names(self.rank))
            out = one if out is None else out.unionByName(one)
        return out

    @property
    def seconds_per_iteration(self) -> float:
        return sum(self.seconds) / max(len(self.seconds), 1)


@dataclass
class IncrementalCP:
    """Decomposes what arrived outside the old box, starting from the previous factors.

    partitioner: greedy or maxmin (or, as controls, range or hash); parts: per mode (default: as many as workers), and
    tasks (default: parts) that the grid's cells are dealt to by the same method, each a block that stays where it is
    through all sweeps. strategy: how the kernel gets factor rows; ``auto`` holds factors on the driver while they are
    small, joins them by broadcast up to its bound and routes them to blocks beyond.
    reuse=False recomputes the inner product from the tensor, to measure what reuse saves. gather=False leaves the
    factors of large modes, which their tasks solve (``owners.OwnedMode``), in the shared folder; else they are arrays.
    """

    rank: int = 10
    mu: float = 0.8
    max_iter: int = 10
    tol: float = 1e-4
    partitioner: str = "maxmin"
    parts: int | None = None
    tasks: int | None = None
    strategy: str = "auto"
    seed: int = 1
    reuse: bool = True
    gather: bool = True

    def fit(self, arrived: DataFrame, shape: tuple[int, ...], prev: Model | None = None) -> Model:
        """``arrived``: the non-zeros outside the box of ``prev`` (all of them without ``prev``), packed or (no
        ``takes_packed``) as rows."""
        spark, shape, is_packed = arrived.sparkSession, tuple(shape), "p1" in arrived.columns
        began, self._owned, self._used = time.time(), {}, {}
        ship_package(spark)
        local = self._local(shape)
        if self.takes_packed(shape):
            cells, model = self._packed(arrived, shape, prev)
        elif is_packed:
            raise ValueError(f"a tensor of sizes {shape} is not taken packed")
        else:
            cells, model = self._partitioned(arrived.select(*(index(n) for n in range(1, order_of(arrived) + 1)), "v"), shape)
            cells = (kernels.packed(cells) if local else cells).persist()
        norm = float(cells.agg(F.sum("norm" if local else F.col("v") * F.col("v"))).first()[0] or 0.0)
        model.partition_seconds = time.time() - began
        if local:
            self._sweep_local(cells, shape, prev, model, norm)
        else:
            self._sweep_frames(spark, cells, shape, prev, model, norm)
        for x in (cells, *self._owned.values()):
            x.unpersist()
        return model

    def _local(self, shape: tuple[int, ...]) -> bool:
        return sum(shape) * self.rank * 8 <= LOCAL_FACTOR_BYTES if self.strategy == "auto" else self.strategy == "local"

    def takes_packed(self, shape: tuple[int, ...]) -> bool:
        """Whether a tensor of these sizes is worked through as arrays from the first step on."""
        return self._local(shape) and self.partitioner in ("greedy", "maxmin") and max(shape) <= partitioning.DRIVER_SLICES

    def _partitioned(self, coo: DataFrame, shape: tuple[int, ...]) -> tuple[DataFrame, Model]:
        """The non-zeros in their blocks and a model that knows how they lie."""
        p = self.parts or partitioning.default_parts(coo.sparkSession, coo.count())
        maps, nnz = partitioning.divide(coo, shape, p, self.partitioner)
        self._tasks = self.tasks or p
        dealt, held = partitioning.place(partitioning.assign_cells(coo, maps), maps, self._tasks, self.partitioner)
        model = Model(shape, self.rank, {}, nnz_read=nnz, loads={n: m.loads for n, m in enumerate(maps, 1)}, task_loads=held)
        return dealt.sortWithinPartitions("block", index(1)), model

    def _packed(self, coo: DataFrame, shape: tuple[int, ...], prev: Model | None = None) -> tuple[DataFrame, Model]:
        """As ``_partitioned``, by arrays from the first step on: the blocks, packed and held.

        Where a mode's sums of all tasks would not come to the driver as they are, every task would send sums of most of
        its rows; each such mode has a copy of the tensor instead, whose tasks are the mode's parts and hold its rows. The
        first of them serves the other modes too. Only rows of slices with non-zeros are sent to the tasks then.
        """
        spark = coo.sparkSession
        loose = coo if "p1" in coo.columns else kernels.packed(coo.coalesce(spark.sparkContext.defaultParallelism)).persist()
        if loose is not coo:
            loose.count()
        with runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1"):  # a row is arrays of megabytes
            hists = blocks.slice_counts(loose, shape)
        p = self.parts or partitioning.default_parts(spark, int(hists[1].sum()))
        maps, nnz = partitioning.divide(coo, shape, p, self.partitioner, hists)
        self._tasks = self.tasks or p
        large = [n for n, m in enumerate(maps, 1) if len(m.loads) == self._tasks and not kernels.few_sums(shape[n - 1], self.rank, self._tasks)]
        self._used = {n: owners.layout(h, maps[n - 1].part) if n in large else np.flatnonzero(h) for n, h in sorted(hists.items())} if large else {}
        del hists
        old = {n: (prev.packed_rows(spark, n), prev.shape[n - 1]) if prev else (None, 0) for n in large}
        self._owned = {n: owners.OwnedMode(loose, n, maps[n - 1].part, self._tasks, self._used, self.rank, self.seed, *old[n]) for n in large}
        if large:
            dealt, held = self._owned[large[0]].cells, maps[large[0] - 1].loads
        else:
            with runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1"):
                dealt, held = blocks.place(loose, maps, self._tasks, self.partitioner, shape)
            dealt = dealt.persist()
        with runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1"):
            for x in [m.cells for m in self._owned.values()] or [dealt]:
                x.count()
        if loose is not coo:
            loose.unpersist()
        return dealt, Model(shape, self.rank, {}, nnz_read=nnz, loads={n: m.loads for n, m in enumerate(maps, 1)}, task_loads=held)

    def _needed(self, rows: np.ndarray, n: int) -> np.ndarray:
        """The rows of mode n that tasks work with."""
        return rows[self._used[n]] if n in self._used else rows

    def _kernel(self, cells: DataFrame, shape: tuple[int, ...], n: int, sent: dict) -> np.ndarray:
        sizes = {k: np.broadcast_to(0.0, (len(self._used.get(k, range(size))), self.rank)) for k, size in enumerate(shape, 1)}
        sums = kernels.mttkrp_numpy(cells, sizes, n, self._tasks, sent)
        if n not in self._used:
            return sums
        out = np.zeros((shape[n - 1], self.rank))
        out[self._used[n]] = sums
        return out

    def _settled(self, model: Model, products: Products, norm: float, inner: float) -> bool:
        loss = products.loss_complement(norm, inner)
        if products.previous and all(p.any() for p in products.previous.values()):
            loss += products.loss_old_box(self.mu)
        model.history.append(loss)
        h = model.history
        return len(h) > 1 and h[-2] - h[-1] <= self.tol * abs(h[-2])

    def _sweep_local(self, cells: DataFrame, shape, prev: Model | None, model: Model, norm: float) -> None:
        spark, order, rank, owned = cells.sparkSession, len(shape), self.rank, self._owned
        rest = [n for n in range(1, order + 1) if n not in owned]
        old = {n: prev.array(n) if prev else np.zeros((0, rank)) for n in rest}
        now = {n: np.concatenate([old[n], kernels.init_numpy(n, len(old[n]), shape[n - 1], rank, self.seed)]) for n in rest}
        products, sent = Products(), {}
        for n in range(1, order + 1):
            if n in owned:  # no task needs the start rows of the mode that is solved first
                sent[n] = owned[n].start(products, n > 1 or not self.max_iter)
            else:
                products.set_mode(n, now[n], old[n])
                sent[n] = kernels.send_rows(spark, self._needed(now[n], n))
        for _ in range(self.max_iter):
            began = time.time()
            for n in range(1, order + 1):
                if n in owned:
                    new, inner = owned[n].update(products, self.mu, sent)
                else:
                    m = self._kernel(cells, shape, n, sent)
                    k = len(old[n])
                    weigh, solve = products.retained_solver(n, self.mu)
                    now[n] = np.concatenate([(old[n] @ weigh + m[:k]) @ solve, m[k:] @ products.fresh_solver(n)])
                    products.set_mode(n, now[n], old[n])
                    new, inner = kernels.send_rows(spark, self._needed(now[n], n)), float((m * now[n]).sum())
                if sent[n] is not None:
                    kernels.let_go(spark, sent[n])
                sent[n] = new
            if not self.reuse:
                inner = owned[1].inner(sent) if 1 in owned else float((self._kernel(cells, shape, 1, sent) * now[1]).sum())
            model.seconds.append(time.time() - began)
            if self._settled(model, products, norm, inner):
                break
        for n in owned:
            found = owned[n].factor(sent[n])
            now[n] = owners.gathered_rows(found, shape[n - 1], rank) if self.gather else stage(found, f"mode{n}")
        for x in sent.values():
            if x is not None:
                kernels.let_go(spark, x)
        model.factors, model.products = dict(sorted(now.items())), products

    def _sweep_frames(self, spark, cells: DataFrame, shape, prev: Model | None, model: Model, norm: float) -> None:
        order, rank = len(shape), self.rank
        strategy = kernels.choose_strategy(sum(shape), rank) if self.strategy == "auto" else self.strategy
        routing = {k: stage(r, f"route{k}") for k, r in kernels.routes(cells).items()} if strategy == "cell" else None
        sizes = {n: prev.shape[n - 1] if prev else 0 for n in range(1, order + 1)}
        zero = spark.range(0).select(F.col("id").alias("idx"), *(F.lit(0.0).alias(c) for c in names(rank)))
        old = {n: prev.frame(spark, n) if prev else zero for n in sizes}
        now = {n: stage(old[n].unionByName(kernels.init_rows(spark, n, sizes[n], shape[n - 1], rank, self.seed)), f"mode{n}") for n in sizes}
        products = Products()

        def refresh(n: int) -> None:
            before, after = kernels.split_rows(now[n].select("idx", *names(rank)), sizes[n])
            products.retained[n], products.fresh[n] = (kernels.matrix(kernels.gram(x), rank) for x in (before, after))
            products.cross[n] = kernels.matrix(kernels.cross_gram(old[n], before), rank)
            if n not in products.previous:
                products.previous[n] = kernels.matrix(kernels.gram(old[n]), rank)

        for n in sizes:
            refresh(n)
        for _ in range(self.max_iter):
            began = time.time()
            for n in range(1, order + 1):
                with runtime_setting(spark, "spark.sql.requireAllClusterKeysForCoPartition", "false" if strategy == "cell" else None):
                    m = stage(kernels.mttkrp(cells, now, n, strategy, routing=routing), f"kernel{n}")
                retained = update_retained(old[n], m, products, n, self.mu)
                fresh = update_fresh(spark.range(sizes[n], shape[n - 1]).select(F.col("id").alias("idx")), m, products, n)
                used, now[n] = now[n], stage(retained.unionByName(fresh), f"mode{n}")
                refresh(n)
                drop_staged(used)
            inner = (kernels.inner_by_reuse(m, now[order]) if self.reuse else kernels.inner_direct(cells, now)).first()[0]
            model.seconds.append(time.time() - began)
            if self._settled(model, products, norm, float(inner)):
                break
        for r in (routing or {}).values():
            drop_staged(r)
        model.factors, model.products = now, products


@dataclass
class StaticCP(IncrementalCP):
    """The medium-grain static baseline: every snapshot whole and from a random start, same partitioners and kernels."""

    def fit(self, snapshot: DataFrame, shape: tuple[int, ...], prev: Model | None = None) -> Model:
        return super().fit(snapshot, shape, None)


def run_sequence(seq, algo: IncrementalCP, static: bool = False, first: int = 0, last: int | None = None, start: Model | None = None, keep: bool = True) -> list[Model]:
    """Models of the steps of a sequence: a cold start, then increments (or static runs of every snapshot).

    ``start``: the model of the first step, if it is known; both methods start alike. Without ``keep`` the factors of a
    model go once the next step has them, so that one step's are held at a time and the models returned have none.
    """
    models: list[Model] = [start] if start else []
    for step in range(first + len(models), (len(seq.shapes) if last is None else last)):
        cells = seq.at(step) if static or not models else seq.arrived(step)
        models.append(algo.fit(cells, seq.shapes[step], None if static or not models else models[-1]))
        if not keep and len(models) > 1:
            models[-2].release()
    if not keep and models:
        models[-1].release()
    return models
