"""Blocks of a packed tensor: slices counted, cells numbered and dealt to tasks as arrays, without a row a non-zero."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from growcp.operators import kernels, partitioning
from growcp.operators.partitioning import Parts

#: Non-zeros of a block that a task sorts at once.
SORTED = 1 << 21


def slice_counts(packed: DataFrame, shape: tuple[int, ...]) -> dict[int, np.ndarray]:
    """nnz of the slices of every mode, from one scan."""
    ends, order = np.cumsum([0, *shape]), len(shape)
    bounds, keys = kernels.spans_of(packed.sparkSession, int(ends[-1]), None)

    def run(batches):
        counts = np.zeros((int(ends[-1]), 1))
        for indices, _ in kernels.unpacked(batches, order):
            for n, i in enumerate(indices):
                counts[ends[n] : ends[n + 1], 0] += np.bincount(i, minlength=shape[n])
        yield from kernels.sums_by_span(counts, bounds, keys)

    found = kernels.added_up(packed.mapInArrow(run, kernels.SUMS_FORM), bounds, 1, True)[:, 0].astype(np.int64)
    return {n: found[ends[n - 1] : ends[n]] for n in range(1, order + 1)}


def place(packed: DataFrame, parts: list[Parts], tasks: int, kind: str, shape: tuple[int, ...]) -> tuple[DataFrame, np.ndarray | None]:
    """As ``partitioning.place`` of the grid that ``parts`` form: a packed tensor with one block a task, and the non-zeros
    of each; a grid of more than ``DRIVER_CELLS`` cells is dealt by hash, and its loads are not gathered (None).

    Every mode's parts are sent as an array. A block's cells are in order of their indices, up to ``SORTED`` at once.
    """
    spark, order = packed.sparkSession, len(shape)
    sizes = [len(p.loads) for p in parts]
    grid = int(np.prod(sizes, dtype=object))
    radix = [int(np.prod(sizes[:n], dtype=object)) for n in range(order)]
    shared = spark.sparkContext.broadcast([p.part.astype(np.int32) for p in parts])

    def cells_of(indices):
        cell = np.zeros(len(indices[0]), dtype=np.int64)
        for part, i, r in zip(shared.value, indices, radix):
            cell += part.take(i) * np.int64(r)
        return cell

    to, loads = None, None
    if grid <= partitioning.DRIVER_CELLS:

        def count(batches):
            counts = np.zeros(grid, dtype=np.int64)
            for indices, _ in kernels.unpacked(batches, order):
                counts += np.bincount(cells_of(indices), minlength=grid)
            used = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(counts[used])], names=["cell", "n"])

        found = packed.mapInArrow(count, "cell long, n long").toArrow()
        held = np.zeros(grid, dtype=np.int64)
        np.add.at(held, found.column("cell").to_numpy(), found.column("n").to_numpy())
        to = partitioning.deal_cells(held, tasks, kind)
        loads = np.bincount(to, weights=held, minlength=tasks).astype(np.int64)

    def task_of(indices):
        cell = cells_of(indices)
        return to[cell] if to is not None else (cell % 2147483648 * 1103515245 + 12345) % 2147483648 * 48271 % 2147483647 % tasks

    return _settled(packed, task_of, tasks, shape), loads


def owned(packed: DataFrame, n: int, part: np.ndarray, tasks: int, used: dict[int, np.ndarray], old: DataFrame | None = None) -> tuple:
    """A packed tensor whose slices of mode n each lie whole in the task that is their part, so that a task's sums of
    their rows are the sums. A task's cells are in order of that index, then of the others, up to ``SORTED`` at once.

    Slices go by their place in ``used``, the slices with non-zeros of every mode. Indices of modes of up to 2^16 of
    them take 16 bits, and values 32 if they are the same so. ``old``: previous rows of mode n (``packed_rows``), which
    are dealt like the slices and lie beside a task's cells as (idx, rows).
    The broadcast that the plan uses comes second, to be destroyed once the tensor is no longer held.
    """
    numbers = []
    for at in used.values():
        numbers.append(np.zeros(int(at.max()) + 1 if len(at) else 0, dtype=np.int32))
        numbers[-1][at] = np.arange(len(at))
    shared = packed.sparkSession.sparkContext.broadcast((part.astype(np.int32), numbers))
    number = lambda indices: [to.take(i) for to, i in zip(shared.value[1], indices)]
    slices = lambda at: shared.value[0].take(at)
    return _settled(packed, lambda indices: slices(indices[n - 1]), tasks, tuple(len(at) for at in used.values()), n, number, old, slices), shared


#: Rows of a factor as arrays: indices (64 bits) and rows (doubles) of up to ``ROWS_AT_ONCE``.
ROWS_FORM, ROWS_AT_ONCE = "idx binary, rows binary", 1 << 16


def packed_rows(idx: np.ndarray, rows: np.ndarray):
    """Factor rows as batches of ``ROWS_FORM``, a row each."""
    for lo in range(0, len(idx), ROWS_AT_ONCE):
        here = slice(lo, lo + ROWS_AT_ONCE)
        blobs = [pa.array([x[here].tobytes()], pa.binary()) for x in (idx.astype(np.int64, copy=False), rows)]
        yield pa.RecordBatch.from_arrays(blobs, names=["idx", "rows"])


def rows_held(batches, at: int = 0):
    """(indices, rows in one flat array) of each row of ``ROWS_FORM``, whose columns are ``at`` and the next."""
    for batch in batches:
        for k in range(batch.num_rows):
            if batch.column(at)[k].is_valid:
                yield np.frombuffer(batch.column(at)[k].as_buffer(), np.int64), np.frombuffer(batch.column(at + 1)[k].as_buffer())


def together(held: list[tuple[np.ndarray, np.ndarray]], rank: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The pairs of ``rows_held`` as one, in order of the indices."""
    idx = np.concatenate([np.zeros(0, np.int64), *(i for i, _ in held)])
    rows = np.concatenate([np.zeros(0), *(r for _, r in held)]).reshape(len(idx), -1 if len(idx) else rank or 0)
    if (idx[1:] < idx[:-1]).any():
        by = np.argsort(idx)
        idx, rows = idx[by], rows[by]
    return idx, rows


def _settled(packed: DataFrame, task_of, tasks: int, shape: tuple[int, ...], first: int | None = None, number=None, old: DataFrame | None = None, old_task=None) -> DataFrame:
    """A packed tensor with the cells where ``task_of`` their indices says, in order of the indices (changed by
    ``number``), that of mode ``first`` before the others; with ``first`` in narrow types, and with columns for the rows
    of ``old``, which lie where ``old_task`` says."""
    order = len(shape)
    keys = np.array(partitioning.block_keys(packed.sparkSession, tasks))
    columns = [f"p{n}" for n in range(1, order + 1)]
    extra = ["idx", "rows"] if first is not None else []
    nothing = lambda size: [pa.nulls(size, pa.binary()) for _ in extra]
    ranked = sorted(range(order), key=lambda k: k + 1 != first)
    narrow = first is not None and max(shape) > 1 << 16

    def typed(arrays):
        out = [a.astype(np.uint16 if narrow and size <= 1 << 16 else np.int32, copy=False) for a, size in zip(arrays, shape)]
        short = arrays[-1].astype(np.float32) if narrow else None
        return [*out, short if narrow and (short == arrays[-1]).all() else arrays[-1]]

    def deal(batches):
        for indices, v in kernels.unpacked(batches, order):
            task = task_of(indices)
            indices = number(indices) if number else indices
            by = np.argsort(task.astype(np.uint16) if tasks <= 1 << 16 else task, kind="stable")
            ends = np.cumsum(np.bincount(task, minlength=tasks))
            rows = [(t, by[lo:hi]) for t, (lo, hi) in enumerate(zip([0, *ends], ends)) if hi > lo]
            blobs = [pa.array([a[at].tobytes() for _, at in rows], pa.binary()) for a in typed([*indices, v])]
            yield pa.RecordBatch.from_arrays([pa.array([int(keys[t]) for t, _ in rows]), *nothing(len(rows)), *blobs], names=["block", *extra, *columns, "v"])

    def deal_old(batches):
        for idx, flat in rows_held(batches):
            task, rows = old_task(idx), flat.reshape(len(idx), -1)
            for t in np.unique(task):
                own = task == t
                blobs = [pa.array([x.tobytes()], pa.binary()) for x in (idx[own], rows[own])]
                yield pa.RecordBatch.from_arrays([pa.array([int(keys[t])]), *blobs, *(pa.array([b""], pa.binary()) for _ in range(order + 1))], names=["block", *extra, *columns, "v"])

    def row_of(arrays):
        v = arrays[-1]
        blobs = [pa.array([a.tobytes()], pa.binary()) for a in typed(arrays)]
        return pa.RecordBatch.from_arrays([pa.array([float(v @ v)]), *nothing(1), *blobs], names=["norm", *extra, *columns, "v"])

    def whole(held):
        arrays = [np.concatenate(x) for x in zip(*held)]
        if np.prod(shape, dtype=object) < 1 << 63:
            key = np.zeros(len(arrays[0]), dtype=np.int64)
            for k in ranked:
                key = key * np.int64(shape[k]) + arrays[k]
            by = np.argsort(key)
        else:
            by = np.lexsort([arrays[k] for k in reversed(ranked)])
        for lo in range(0, len(by), kernels.PACKED):
            yield row_of([a[by[lo : lo + kernels.PACKED]] for a in arrays])

    def settle(batches):
        held, cells, rows = [], 0, []
        for batch in batches:
            rows += rows_held([batch], 1) if extra else []
            for indices, v in kernels.unpacked([batch], order):
                if len(v):
                    held.append([*indices, v])
                    cells += len(v)
            if cells >= SORTED:
                yield from whole(held)
                held, cells = [], 0
        for batch in packed_rows(*together(rows)) if rows else ():
            yield pa.RecordBatch.from_arrays([pa.array([0.0]), *batch.columns, *(pa.array([b""], pa.binary()) for _ in range(order + 1))], names=["norm", *extra, *columns, "v"])
        if cells:
            yield from whole(held)

    more = "".join(f"{c} binary, " for c in extra)
    form = ", ".join([*(f"{c} binary" for c in columns), "v binary"])
    dealt = packed.mapInArrow(deal, f"block long, {more}{form}")
    if old is not None:
        dealt = dealt.unionByName(old.mapInArrow(deal_old, f"block long, {more}{form}"))
    return dealt.repartition(tasks, "block").mapInArrow(settle, f"norm double, {more}{form}")
