"""A large mode whose parts are tasks: they hold its cells and previous rows, and solve its rows themselves."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from growcp.operators import blocks, kernels
from growcp.operators.algebra import Products
from growcp.session import runtime_setting


def layout(hist: np.ndarray, part: np.ndarray) -> np.ndarray:
    """Slices with non-zeros, by part and then by index, so that a part's rows are a range."""
    at = np.flatnonzero(hist)
    return at[np.argsort(part[at], kind="stable")]


class OwnedMode:
    """Mode n of a packed tensor, dealt by its parts to as many tasks.

    Rows of slices with non-zeros go to the tasks of the other modes by files in the shared folder, and the driver gets
    products alone. Where Python has no access to that folder's file system, they are broadcast: the driver gets them one
    mode at a time and does not keep them.
    """

    def __init__(self, packed: DataFrame, n: int, part: np.ndarray, tasks: int, used: dict[int, np.ndarray], rank: int, seed: int, old: DataFrame | None = None, old_size: int = 0):
        self.spark, self.n, self.rank, self.seed, self.old_size, self.order = packed.sparkSession, n, rank, seed, old_size, len(used)
        self.size = len(part)
        self.bounds = np.concatenate([[0], np.cumsum(np.bincount(part[used[n]], minlength=tasks))]).astype(np.int64)
        cells, self.dealt = blocks.owned(packed, n, part, tasks, used, old)
        self.cells = cells.persist()
        self.layout = self.spark.sparkContext.broadcast((self.bounds, used[n].astype(np.int32), part.astype(np.int32)))
        self.solved: tuple | None = None

    def unpersist(self) -> None:
        self.cells.unpersist()
        for x in (self.layout, self.dealt):
            x.destroy()

    def _task(self):
        """What the functions below do in a task, without this object."""
        n, rank, seed, old_size, order, shared = self.n, self.rank, self.seed, self.old_size, self.order, self.layout

        class Task:
            def __init__(self):
                bounds, used, self.part = shared.value
                self.number = TaskContext.get().partitionId()
                self.lo, self.hi = int(bounds[self.number]), int(bounds[self.number + 1])
                self.used = used[self.lo : self.hi].astype(np.int64)
                self.kept = int(np.searchsorted(self.used, old_size))

            def hold(self, held) -> None:
                self.old_idx, self.old = blocks.together(held, rank)
                self.at = np.searchsorted(self.old_idx, self.used[: self.kept])

            def fresh(self) -> np.ndarray:
                own = np.flatnonzero(self.part == self.number)
                return own[own >= old_size]

            def start(self, idx: np.ndarray) -> np.ndarray:
                return kernels.init_at(n, idx, rank, seed)

            def sums(self, batches, tables) -> np.ndarray:
                """The kernel's rows of the used slices; previous rows that pass are held."""
                sums, held = np.zeros((self.hi - self.lo, rank)), []
                for batch in batches:
                    held += blocks.rows_held([batch])
                    for indices, v in kernels.unpacked([batch], order):
                        kernels._add_terms(sums, indices[0].astype(np.int32) - np.int32(self.lo), indices[1:], v, tables)
                self.hold(held)
                return sums

        return Task

    def _run(self, columns: list[str], work, form: str) -> DataFrame:
        """``work``, a generator of batches of ``form``, in every task on its cells."""
        kind = self._task()

        def run(batches):
            yield from work(kind(), batches)

        return self.cells.select(*columns).mapInArrow(run, form)

    def _arrow(self, frame: DataFrame) -> list[pa.RecordBatch]:
        """A frame of a row or a few a task, from one stage over held blocks: nothing to plan anew or to compile."""
        spark = self.spark
        with runtime_setting(spark, "spark.sql.adaptive.enabled", "false"), runtime_setting(spark, "spark.sql.codegen.wholeStage", "false"), runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1"):
            return frame.toArrow().to_batches()

    def _told(self, columns: list[str], work) -> tuple:
        """Rows of the used slices as tasks receive them (None if there are none), and numbers added up over the tasks in
        their order, of what ``work`` returns."""
        folder = kernels.shared_folder(self.spark)

        def told(task, batches):
            rows, numbers = work(task, batches)
            held = b"" if not len(rows) else kernels.write_rows(folder, rows).encode() if folder else np.ascontiguousarray(rows).tobytes()
            blobs = [pa.array([x], pa.binary()) for x in (held, numbers.tobytes())]
            yield pa.RecordBatch.from_arrays([pa.array([task.number], pa.int32()), *blobs], names=["task", "rows", "numbers"])

        found = self._arrow(self._run(columns, told, "task int, rows binary, numbers binary"))
        files, sums, rows = [], {}, None
        while found:
            batch = found.pop()  # let go of as it is copied
            for k in range(batch.num_rows):
                t, held = batch.column(0)[k].as_py(), batch.column(1)[k].as_buffer()
                sums[t] = np.frombuffer(batch.column(2)[k].as_buffer()).copy()
                if held.size and folder:
                    files.append((int(self.bounds[t]), held.to_pybytes().decode()))
                elif held.size:
                    rows = np.empty((int(self.bounds[-1]), self.rank)) if rows is None else rows
                    rows[self.bounds[t] : self.bounds[t + 1]] = np.frombuffer(held).reshape(-1, self.rank)
        numbers = sum(sums[t] for t in sorted(sums))
        if files:
            return kernels.RowFiles(folder, sorted(files), int(self.bounds[-1]), self.rank), numbers
        return None if rows is None else kernels.send_rows(self.spark, rows), numbers

    def _columns(self) -> list[str]:
        return ["idx", "rows", *(f"p{k}" for k in (self.n, *(k for k in range(1, self.order + 1) if k != self.n))), "v"]

    def _put(self, products: Products, numbers: np.ndarray) -> None:
        r2 = self.rank * self.rank
        for k, held in enumerate((products.retained, products.fresh, products.cross)):
            held[self.n] = numbers[k * r2 : (k + 1) * r2].reshape(self.rank, self.rank)

    def start(self, products: Products, rows: bool = True):
        """The start rows of the used slices (without ``rows`` none), previous ones and fresh ones, as tasks receive them."""

        def work(task, batches):
            task.hold(list(blocks.rows_held(batches)))
            gram, fresh = task.old.T @ task.old, task.start(task.fresh())
            found = np.concatenate([task.old[task.at], task.start(task.used[task.kept :])]) if rows else np.zeros((0, task.old.shape[1]))
            return found, np.concatenate([x.ravel() for x in (gram, fresh.T @ fresh, gram)])

        out, numbers = self._told(["idx", "rows"], work)
        self._put(products, numbers)
        products.previous[self.n] = products.retained[self.n].copy()
        return out

    def update(self, products: Products, mu: float, sent: dict) -> tuple:
        """The mode's rows solved, and its products with them: rows of the used slices as tasks receive them, and the
        inner product of the tensor and the model."""
        others = [k for k in range(1, self.order + 1) if k != self.n]
        tables = [sent[k] for k in others]
        weigh, solve = products.retained_solver(self.n, mu)
        solve_fresh = products.fresh_solver(self.n)
        self.solved = weigh, solve

        def work(task, batches):
            m = task.sums(batches, [kernels.received(x) for x in tables])
            both = task.old @ weigh
            both[task.at] += m[: task.kept]
            kept = both @ solve
            fresh = m[task.kept :] @ solve_fresh
            rows = np.concatenate([kept[task.at], fresh])
            inner = np.array([(m * rows).sum()])
            return rows, np.concatenate([x.ravel() for x in (kept.T @ kept, fresh.T @ fresh, task.old.T @ kept, inner)])

        out, numbers = self._told(self._columns(), work)
        self._put(products, numbers)
        return out, float(numbers[-1])

    def inner(self, sent: dict) -> float:
        """The inner product of the tensor and the model, from another pass over the tensor."""
        tables, own = [sent[k] for k in range(1, self.order + 1) if k != self.n], sent[self.n]

        def work(task, batches):
            m = task.sums(batches, [kernels.received(x) for x in tables])
            inner = (m * kernels.received(own)[task.lo : task.hi]).sum()
            return m[:0], np.array([inner])

        return float(self._told(self._columns(), work)[1][0])

    def factor(self, sent) -> DataFrame:
        """All rows of the mode (``blocks.ROWS_FORM``): those of used slices as ``sent``, retained ones without cells from
        the last solution, and zeros for fresh ones without cells."""
        solved = self.solved

        def work(task, batches):
            task.hold(list(blocks.rows_held(batches)))
            kept = (task.old @ solved[0]) @ solved[1] if solved else task.old.copy()
            fresh_idx = task.fresh()
            fresh = np.zeros((len(fresh_idx), kept.shape[1])) if solved else task.start(fresh_idx)
            rows = kernels.received(sent)[task.lo : task.hi] if task.hi > task.lo else np.zeros((0, kept.shape[1]))
            kept[task.at] = rows[: task.kept]
            fresh[np.searchsorted(fresh_idx, task.used[task.kept :])] = rows[task.kept :]
            yield from blocks.packed_rows(np.concatenate([task.old_idx, fresh_idx]), np.concatenate([kept, fresh]))

        return self._run(["idx", "rows"], work, blocks.ROWS_FORM)


def gathered_rows(frame: DataFrame, size: int, rank: int) -> np.ndarray:
    """All rows of a factor on the driver, from ``blocks.ROWS_FORM``."""
    out = np.zeros((size, rank))
    found = frame.toArrow().to_batches()
    while found:
        for idx, flat in blocks.rows_held([found.pop()]):
            out[idx] = flat.reshape(len(idx), rank)
    return out


def unpacked_rows(frame: DataFrame, rank: int) -> DataFrame:
    """(idx, f0..) from ``blocks.ROWS_FORM``."""
    letters = kernels.names(rank)

    def run(batches):
        for idx, flat in blocks.rows_held(batches):
            rows = flat.reshape(len(idx), rank)
            yield pa.RecordBatch.from_arrays([pa.array(idx), *(pa.array(np.ascontiguousarray(rows[:, r])) for r in range(rank))], names=["idx", *letters])

    return frame.mapInArrow(run, ", ".join(["idx long", *(f"{c} double" for c in letters)]))


def packed_frame(rows: DataFrame, rank: int) -> DataFrame:
    """``blocks.ROWS_FORM`` from (idx, f0..)."""

    def run(batches):
        for b in batches:
            columns = [b.column(k).to_numpy(zero_copy_only=False) for k in range(rank + 1)]
            yield from blocks.packed_rows(columns[0], np.stack(columns[1:], axis=1).astype(np.float64))

    return rows.select("idx", *kernels.names(rank)).mapInArrow(run, blocks.ROWS_FORM)
