"""Row-wise kernels on coordinate tensors and factor tables (idx, f0..f{R-1}).

The heavy one multiplies the unfolded tensor with the Khatri-Rao product of the other factors; neither is ever
built: each non-zero adds its value times the entrywise product of the other modes' rows to a row of the result.
"""

from __future__ import annotations

import uuid
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.fs  # noqa: F401
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from growcp.operators.partitioning import block_keys
from growcp.operators.tensor import index, order_of
from growcp.session import discard, runtime_setting, ship_package, staging_root

#: Bytes of factor rows that are broadcast at most; larger factors are joined by shuffle or routed to cells.
BROADCAST_BYTES = 256 << 20
#: Bytes of all tasks' partial sums together up to which they come to the driver without a shuffle.
PARTIAL_BYTES = 64 << 20
#: Non-zeros that a task packs into one row of arrays, and those it works on at once.
PACKED, AT_ONCE = 1 << 16, 1 << 15


def rank_of(factor: DataFrame) -> int:
    return sum(1 for c in factor.columns if c[:1] == "f" and c[1:].isdigit())


def names(rank: int, letter: str = "f") -> list[str]:
    return [f"{letter}{r}" for r in range(rank)]


def _product(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a * b, columns)


def _renamed(factor: DataFrame, k: int, rank: int) -> DataFrame:
    return factor.select(F.col("idx").alias(index(k)), *(F.col(f"f{r}").alias(f"a{k}_{r}") for r in range(rank)))


def choose_strategy(rows: int, rank: int, routed_rows: int | None = None) -> str:
    """Kernel strategy from the number of factor rows: broadcast while they are small, else cells (or plain shuffle if
    nearly every cell needs every row anyway)."""
    if rows * rank * 8 <= BROADCAST_BYTES:
        return "broadcast"
    if routed_rows is not None and routed_rows > 50 * rows:
        return "shuffle"
    return "cell"


def chosen(coo: DataFrame, factors: dict[int, DataFrame], strategy: str, rank: int) -> str:
    """``strategy``, or for ``auto`` the one that the counted rows of ``factors`` ask for; rows beyond the bound are never
    broadcast, whoever asks."""
    if strategy in ("shuffle", "hash", "cell"):
        return strategy
    best = choose_strategy(sum(f.count() for f in factors.values()), rank)
    if best == "cell" and not {"block", "cell"} & set(coo.columns):
        best = "shuffle"
    return best if strategy == "auto" or best != "broadcast" else strategy


def mttkrp(coo: DataFrame, factors: dict[int, DataFrame], n: int, strategy: str = "auto", by_sub: bool = False, routing: dict[int, DataFrame] | None = None) -> DataFrame:
    """(idx, m0..): per index of mode n the sum over its non-zeros of value times the other modes' rows.

    broadcast: factor rows go to the non-zeros' tasks, if they are small enough; shuffle: plain joins; cell: non-zeros
    stay with their block or cell, needed rows are routed there (by ``routing``, if it is known) and partial sums come
    back; arrow: as broadcast, with sums per task in numpy; auto: broadcast or, beyond ``BROADCAST_BYTES``, cell or
    shuffle. ``by_sub`` keeps the blocks of a complement apart.
    """
    others = [k for k in range(1, order_of(coo) + 1) if k != n]
    rank = rank_of(factors[others[0]])
    keys = (["sub"] if by_sub else []) + [index(n)]
    strategy = chosen(coo, {k: factors[k] for k in others}, strategy, rank)
    if strategy == "cell":
        return _mttkrp_cell(coo, factors, n, others, rank, keys, routing)
    out = coo
    for k in others:
        rows = _renamed(factors[k], k, rank)
        out = out.join(rows.hint({"broadcast": "broadcast", "arrow": "broadcast", "shuffle": "merge", "hash": "shuffle_hash"}[strategy]), index(k))
    terms = [(F.col("v") * _product([F.col(f"a{k}_{r}") for k in others])).alias(f"m{r}") for r in range(rank)]
    rows = out.select(*keys, *terms)
    if strategy == "arrow":
        rows = _sums_by_task(rows, keys, rank)
    done = rows.groupBy(*keys).agg(*(F.sum(f"m{r}").alias(f"m{r}") for r in range(rank)))
    return done.withColumnRenamed(index(n), "idx")


def routes(coo: DataFrame) -> dict[int, DataFrame]:
    """For each mode (block or cell, index) of the factor rows that are needed there; staged by those who use it again."""
    at = "block" if "block" in coo.columns else "cell"
    return {k: coo.select(at, index(k)).distinct() for k in range(1, order_of(coo) + 1)}


def _mttkrp_cell(coo, factors, n, others, rank, keys, routing=None):
    out, at, routing = coo, "block" if "block" in coo.columns else "cell", routing or routes(coo)
    for k in others:
        routed = routing[k].join(_renamed(factors[k], k, rank), index(k)).hint("shuffle_hash")
        out = out.join(routed, [at, index(k)])
    terms = [(F.col("v") * _product([F.col(f"a{k}_{r}") for k in others])).alias(f"m{r}") for r in range(rank)]
    sums = [F.sum(f"m{r}").alias(f"m{r}") for r in range(rank)]
    partial = out.select(at, *keys, *terms).groupBy(at, *keys).agg(*sums)
    return partial.groupBy(*keys).agg(*sums).withColumnRenamed(index(n), "idx")


def _sums_by_task(rows: DataFrame, keys: list[str], rank: int) -> DataFrame:
    ship_package(rows.sparkSession)
    schema = rows.schema

    def run(batches):
        for batch in batches:
            at = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(len(keys))])
            unique, inverse = np.unique(at, axis=1, return_inverse=True)
            sums = [np.bincount(inverse.ravel(), weights=batch.column(len(keys) + r).to_numpy(zero_copy_only=False), minlength=unique.shape[1]) for r in range(rank)]
            arrays = [pa.array(unique[i], type=batch.column(i).type) for i in range(len(keys))] + [pa.array(s) for s in sums]
            yield pa.RecordBatch.from_arrays(arrays, names=batch.schema.names)

    return rows.mapInArrow(run, schema)


def split_rows(rows: DataFrame, old_size: int) -> tuple[DataFrame, DataFrame]:
    """Rows of retained and of fresh indices."""
    return rows.where(F.col("idx") < old_size), rows.where(F.col("idx") >= old_size)


def packed_form(order: int) -> str:
    return ", ".join(["norm double", *(f"p{n} binary" for n in range(1, order + 1)), "v binary"])


def packed_row(arrays: list[np.ndarray]) -> list[pa.Array]:
    """Arrays of indices and values as one row (norm, p1.., v)."""
    v = arrays[-1].astype(np.float64, copy=False)
    blobs = [pa.array([a.astype(np.int32, copy=False).tobytes()], pa.binary()) for a in arrays[:-1]]
    return [pa.array([float(v @ v)]), *blobs, pa.array([v.tobytes()], pa.binary())]


def unpacked(batches, order: int):
    """Per row of ``packed``, whose columns p1.., v are the last of a batch: arrays of indices and of values.

    The longest index array is of 32 bits; beside it others may be of 16, and values of 32 (``blocks.owned``).
    """
    for batch in batches:
        columns = batch.columns[-order - 1 :]
        for k in range(batch.num_rows):
            blobs = [c[k].as_buffer() for c in columns]
            wide = max(x.size for x in blobs[:-1])
            indices = [np.frombuffer(x, np.int32 if x.size == wide else np.uint16) for x in blobs[:-1]]
            yield indices, np.frombuffer(blobs[-1], np.float32 if blobs[-1].size == wide else np.float64).astype(np.float64, copy=False)


def packed(coo: DataFrame, by: str | None = None) -> DataFrame:
    """The non-zeros of each task as arrays: rows (norm, p1.., v) of up to ``PACKED`` cells, whose indices and values
    are binary, so that a sweep moves a few values a task instead of a row a cell; norm is the sum of squares.

    ``by``: an int column, which a row's cells have in common and which comes first.
    """
    order = order_of(coo)
    ship_package(coo.sparkSession)
    names_of_row = [*([by] if by else []), "norm", *(f"p{n}" for n in range(1, order + 1)), "v"]

    def whole(held):
        arrays = [np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in held]) for c in range(held[0].num_columns)]
        if not by:
            return pa.RecordBatch.from_arrays(packed_row(arrays), names=names_of_row)
        common = arrays.pop()
        values = np.unique(common)
        rows = [packed_row([a[common == x] for a in arrays]) for x in values]
        return pa.RecordBatch.from_arrays([pa.array(values, pa.int32()), *(pa.concat_arrays(c) for c in zip(*rows))], names=names_of_row)

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= PACKED:
                yield whole(held)
                held, rows = [], 0
        if rows:
            yield whole(held)

    columns = [*(index(n) for n in range(1, order + 1)), "v", *([by] if by else [])]
    return coo.select(*columns).mapInArrow(run, (f"{by} int, " if by else "") + packed_form(order))


def _arrays(batches, others: list[int], is_packed: bool):
    """(indices of the mode, indices of the others, values) of each batch."""
    if is_packed:
        for indices, v in unpacked(batches, len(others) + 1):
            yield indices[0], indices[1:], v
        return
    for batch in batches:
        columns = [batch.column(c).to_numpy(zero_copy_only=False) for c in range(len(others) + 2)]
        yield columns[0], columns[1:-1], columns[-1]


def _add_terms(sums: np.ndarray, at: np.ndarray, rest: list[np.ndarray], v: np.ndarray, tables: list[np.ndarray]) -> None:
    """Adds every value times the entrywise product of its rows of ``tables`` to row ``at`` of ``sums``.

    A few cells at a time, whose rows stay in cache. Where rows are many, cells are taken in order of their row, so that
    the work depends on the cells alone and not on how many rows there are.
    """
    rows, rank = sums.shape
    if rows > AT_ONCE and (at[1:] < at[:-1]).any():
        order = np.argsort(at)
        at, rest, v = at[order], [i[order] for i in rest], v[order]
    for lo in range(0, len(v), AT_ONCE):
        here = slice(lo, lo + AT_ONCE)
        part = tables[0].take(rest[0][here], axis=0)
        part *= v[here, None]
        for table, i in zip(tables[1:], rest[1:]):
            part *= table.take(i[here], axis=0)
        own = at[here]
        if rows > AT_ONCE:
            first = np.concatenate([[True], own[1:] != own[:-1]])
            used, own = own[first], np.cumsum(first) - 1
        else:
            used, own = slice(None), own.astype(np.int64)
        length = rows if rows <= AT_ONCE else len(used)
        flat = (own[:, None] * rank + np.arange(rank)).ravel()
        sums[used] += np.bincount(flat, weights=part.ravel(), minlength=length * rank).reshape(length, rank)


def spans_of(spark, rows: int, tasks: int | None) -> tuple[np.ndarray, list[int]]:
    """Bounds of ranges of rows that a task each adds up, and the keys that send them there."""
    count = max(1, min(tasks or spark.sparkContext.defaultParallelism, rows))
    return np.arange(count + 1) * rows // count, block_keys(spark, count)


class Rows:
    """Factor rows on their way to the tasks."""

    def __init__(self, array: np.ndarray):
        self.array = array


def send_rows(spark, array: np.ndarray):
    """A broadcast of factor rows which the driver's Python does not hold beside it."""
    sent = spark.sparkContext.broadcast(Rows(array))
    sent.value.array = None  # it is written by now; tasks read it from there
    return sent


class RowFiles:
    """Factor rows in files of the shared folder, which the tasks that solved them wrote: (first row, file) of each."""

    def __init__(self, folder: str, files: list[tuple[int, str]], rows: int, rank: int):
        self.folder, self.files, self.shape = folder, files, (rows, rank)

    def read(self) -> np.ndarray:
        out = np.empty(self.shape)
        flat = memoryview(out.reshape(-1).view(np.uint8))
        system, folder = pa.fs.FileSystem.from_uri(self.folder)
        for first, name in self.files:
            at = first * self.shape[1] * 8
            with system.open_input_file(f"{folder}/{name}") as f:
                size = f.size()
                if f.readinto(flat[at : at + size]) != size:
                    raise OSError(f"{name} of {self.folder} ended early")
        return out

    def destroy(self, spark) -> None:
        discard(spark, [f"{self.folder}/any"])


def write_rows(folder: str, rows: np.ndarray) -> str:
    """In a task: a file of rows, under a name of this attempt's own."""
    system, at = pa.fs.FileSystem.from_uri(folder)
    name = uuid.uuid4().hex
    system.create_dir(at, recursive=True)
    with system.open_output_stream(f"{at}/{name}", buffer_size=0) as f:
        f.write(memoryview(np.ascontiguousarray(rows).reshape(-1).view(np.uint8)))
    return name


def shared_folder(spark) -> str | None:
    """A new folder that Python can write to in every task, or None if the shared folder's scheme is not such."""
    folder = f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}"
    try:
        pa.fs.FileSystem.from_uri(folder)
    except (pa.ArrowInvalid, pa.ArrowNotImplementedError, OSError):
        return None
    return folder


def let_go(spark, sent) -> None:
    """Delete rows that tasks were sent."""
    sent.destroy(spark) if isinstance(sent, RowFiles) else sent.destroy()


def received(sent) -> np.ndarray:
    """In a task: the rows of a broadcast or of files."""
    if isinstance(sent, RowFiles):
        return sent.read()
    return sent.value.array if isinstance(sent.value, Rows) else sent.value


#: One task's sums of the rows of a range that it met; ``task`` makes the order of additions certain.
SUMS_FORM = "block long, span int, task int, idx binary, sums binary"


def sums_by_span(sums: np.ndarray, bounds: np.ndarray, keys: list[int]):
    """A task's sums as rows of ``SUMS_FORM``, one a range in a batch of its own."""
    task = TaskContext.get().partitionId()
    for k, (lo, hi) in enumerate(zip(bounds, bounds[1:])):
        used = np.flatnonzero(sums[lo:hi].any(axis=1))
        if len(used):
            found = sums[lo + used].tobytes()
            row = [pa.array([keys[k]]), pa.array([k], pa.int32()), pa.array([task], pa.int32()), pa.array([used.astype(np.int32).tobytes()], pa.binary()), pa.array([found], pa.binary())]
            yield pa.RecordBatch.from_arrays(row, names=["block", "span", "task", "idx", "sums"])


def added_up(partial: DataFrame, bounds: np.ndarray, rank: int, settled: bool) -> np.ndarray:
    """The sums of all tasks, rows of ``SUMS_FORM``: every range is added in one task as arrays and comes to the driver
    once. ``settled``: the plan below needs no adaptive planning."""

    def run(batches):
        held = {}
        for batch in batches:
            for k in range(batch.num_rows):
                held.setdefault(batch.column(1)[k].as_py(), []).append((batch.column(2)[k].as_py(), batch.column(3)[k].as_buffer(), batch.column(4)[k].as_buffer()))
        for span in list(held):
            total = np.zeros((int(bounds[span + 1] - bounds[span]), rank))
            for _, at, sums in sorted(held.pop(span), key=lambda x: x[0]):
                total[np.frombuffer(at, np.int32)] += np.frombuffer(sums).reshape(-1, rank)
            yield pa.RecordBatch.from_arrays([pa.array([span], pa.int32()), pa.array([total.tobytes()], pa.binary())], names=["span", "sums"])

    spark = partial.sparkSession
    out = np.zeros((int(bounds[-1]), rank))
    with runtime_setting(spark, "spark.sql.adaptive.enabled", "false" if settled else None):
        table = partial.repartition(len(bounds) - 1, "block").mapInArrow(run, "span int, sums binary").toArrow()
    for span, sums in zip(table.column("span"), table.column("sums")):
        k = span.as_py()
        out[bounds[k] : bounds[k + 1]] = np.frombuffer(sums.as_buffer()).reshape(-1, rank)
    return out


def few_sums(rows: int, rank: int, tasks: int | None) -> bool:
    """Whether all tasks' sums of this many rows come to the driver as they are."""
    return rows * rank * 8 * (tasks or 1 << 20) <= PARTIAL_BYTES


def mttkrp_numpy(coo: DataFrame, factors: dict[int, np.ndarray], n: int, tasks: int | None = None, sent: dict | None = None) -> np.ndarray:
    """The kernel with factors of a checked size sent to tasks as arrays; the sums, as large as one factor, come back.

    ``coo`` may be ``packed``. ``tasks``: how many tasks the tensor has, if known; few small partial sums need no
    shuffle and come as one value a task, others are added by ranges of rows. ``sent``: broadcasts or files of the other
    modes' factors, if they were sent already (of ``factors`` only sizes count then).
    """
    total = sum(f.nbytes for f in factors.values())
    if total > BROADCAST_BYTES:
        raise ValueError(f"factors of {total} bytes are not broadcast; use a joining strategy")
    spark = coo.sparkSession
    ship_package(spark)
    is_packed = "p1" in coo.columns
    others = [k for k in sorted(factors) if k != n]
    rows, rank = factors[n].shape
    shared = {k: sent[k] if sent else spark.sparkContext.broadcast(factors[k]) for k in others}
    few = few_sums(rows, rank, tasks)
    bounds, keys = (None, None) if few else spans_of(spark, rows, tasks)

    def run(batches):
        tables, sums = [received(shared[k]) for k in others], None
        for at, rest, v in _arrays(batches, others, is_packed):
            if sums is None:
                sums = np.zeros((rows, rank))
            _add_terms(sums, at, rest, v, tables)
        if sums is None:
            return
        if not few:
            yield from sums_by_span(sums, bounds, keys)
            return
        used = np.flatnonzero(sums.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array([used.tobytes()], pa.binary()), pa.array([sums[used].tobytes()], pa.binary())], names=["idx", "sums"])

    letter = "p" if is_packed else "i"
    partial = coo.select(*(f"{letter}{k}" for k in (n, *others)), "v").mapInArrow(run, "idx binary, sums binary" if few else SUMS_FORM)
    if few:
        out = np.zeros((rows, rank))
        with runtime_setting(spark, "spark.sql.adaptive.enabled", "false"), runtime_setting(spark, "spark.sql.codegen.wholeStage", "false"), runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1" if is_packed else None):
            found = partial.toArrow()  # one stage over held blocks: nothing to plan anew or to compile
        for at, sums in zip(found.column("idx"), found.column("sums")):
            at = np.frombuffer(at.as_buffer(), np.int64)
            sums = np.frombuffer(sums.as_buffer()).reshape(len(at), rank)
            out[at] += sums
    else:
        out = added_up(partial, bounds, rank, is_packed)
    if not sent:
        for x in shared.values():
            x.destroy()
    return out


def cross_gram(a: DataFrame, b: DataFrame) -> DataFrame:
    """(r, s, g): products of the columns of two factor tables over common rows, summed by partial aggregation."""
    rank = rank_of(a)
    same = a is b
    rows = a if same else a.join(b.select("idx", *(F.col(f"f{r}").alias(f"g{r}") for r in range(rank))), "idx")
    right = (lambda s: F.col(f"f{s}")) if same else (lambda s: F.col(f"g{s}"))
    sums = rows.agg(*(F.coalesce(F.sum(F.col(f"f{r}") * right(s)), F.lit(0.0)).alias(f"g_{r}_{s}") for r in range(rank) for s in range(rank)))
    cells = F.explode(F.array(*(F.struct(F.lit(r).alias("r"), F.lit(s).alias("s"), F.col(f"g_{r}_{s}").alias("g")) for r in range(rank) for s in range(rank))))
    return sums.select(cells.alias("c")).select("c.r", "c.s", "c.g")


def gram(a: DataFrame) -> DataFrame:
    return cross_gram(a, a)


def matrix(rows: DataFrame, rank: int) -> np.ndarray:
    out = np.zeros((rank, rank))
    for x in rows.collect():
        out[x.r, x.s] = x.g
    return out


def predict(coords: DataFrame, factors: dict[int, DataFrame], strategy: str = "auto") -> DataFrame:
    """``coords`` with y, the model's value of each cell; factors are broadcast only up to ``BROADCAST_BYTES``."""
    order = order_of(coords)
    rank, out = rank_of(factors[1]), coords
    small = chosen(coords, factors, strategy, rank) == "broadcast"
    for k in range(1, order + 1):
        rows = _renamed(factors[k], k, rank)
        out = out.join(F.broadcast(rows) if small else rows, index(k))
    y = reduce(lambda a, b: a + b, (_product([F.col(f"a{k}_{r}") for k in range(1, order + 1)]) for r in range(rank)))
    return out.select(*coords.columns, y.alias("y"))


def reconstruct_full(factors: dict[int, DataFrame]) -> DataFrame:
    """All cells of the model, by cross joins: for small tensors and tests."""
    order, rank = len(factors), rank_of(factors[1])
    out = _renamed(factors[1], 1, rank)
    for k in range(2, order + 1):
        out = out.crossJoin(_renamed(factors[k], k, rank))
    y = reduce(lambda a, b: a + b, (_product([F.col(f"a{k}_{r}") for k in range(1, order + 1)]) for r in range(rank)))
    return out.select(*(index(k) for k in range(1, order + 1)), y.alias("y"))


def inner_by_reuse(m: DataFrame, factor: DataFrame) -> DataFrame:
    """Inner product of tensor and model from the kernel's rows of the mode updated last and its factor."""
    rank = rank_of(factor)
    return m.join(factor, "idx").agg(F.coalesce(F.sum(reduce(lambda a, b: a + b, (F.col(f"m{r}") * F.col(f"f{r}") for r in range(rank)))), F.lit(0.0)).alias("inner"))


def inner_direct(coo: DataFrame, factors: dict[int, DataFrame]) -> DataFrame:
    """The same from all non-zeros, another pass over the tensor."""
    return predict(coo, factors).agg(F.coalesce(F.sum(F.col("v") * F.col("y")), F.lit(0.0)).alias("inner"))


def init_rows(spark, mode: int, lo: int, hi: int, rank: int, seed: int = 1) -> DataFrame:
    """Start rows lo..hi-1 of a mode: uniform numbers in (0, 1) that depend on seed, mode, index and column alone."""
    bend = F.col("id") % 9973
    draw = lambda r: ((bend * bend * 31 + bend * (7919 * (r + 1) + 104729 * mode) + (r * r * 613 + mode * 1299709 + seed * 15485863)) % 9973 + 1) / F.lit(9974.0)
    return spark.range(lo, hi).select(F.col("id").alias("idx"), *(draw(r).alias(f"f{r}") for r in range(rank)))


def init_numpy(mode: int, lo: int, hi: int, rank: int, seed: int = 1) -> np.ndarray:
    return init_at(mode, np.arange(lo, hi, dtype=np.int64), rank, seed)


def init_at(mode: int, at: np.ndarray, rank: int, seed: int = 1) -> np.ndarray:
    """``init_rows`` of some indices."""
    bend, r = at[:, None] % 9973, np.arange(rank, dtype=np.int64)[None, :]
    return ((bend * bend * 31 + bend * (7919 * (r + 1) + 104729 * mode) + r * r * 613 + mode * 1299709 + seed * 15485863) % 9973 + 1) / 9974.0
