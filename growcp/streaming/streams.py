"""Streaming front end: facts become mode indices, windows, counters and growth steps of the decomposition."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from growcp.operators import decompose, snapshots
from growcp.operators.tensor import from_table, inside
from growcp.session import runtime_setting, ship_package, staging_root
from growcp.sources.formats import FactorStore

#: The state store that processors of arbitrary state need.
STATE_STORE = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """File stream with the declared schema, over a folder or the one file that ``path`` names."""
    reader = spark.readStream.schema(EVENTS)
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    if p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isFile():
        reader, path = reader.option("pathGlobFilter", p.getName()), p.getParent().toString()
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(path)


def drain(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None, store: str | None = None) -> DataFrame | None:
    """Run a stream over all that is there now. append, update: everything that was written; complete: the last state.

    store: class of the state store, if not the session's.
    """
    spark = stream.sparkSession
    root = f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}"
    schema, last = stream.schema, []

    def keep(df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{root}/out/batch={number}")
        last.append(number)

    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True)
    with runtime_setting(spark, "spark.sql.streaming.stateStore.providerClass", store):
        run = writer.foreachBatch(each or keep).start()
        run.awaitTermination()
    if each is not None:
        return None
    if not last:
        return spark.createDataFrame([], schema)
    where = [f"{root}/out/batch={n}" for n in (last[-1:] if mode == "complete" else last)]
    return spark.read.schema(schema).parquet(*where)


def hour_index(column: str, start: str) -> F.Column:
    return F.floor((F.unix_timestamp(column) - F.unix_timestamp(F.lit(start))) / 3600)


def split_late(batch: DataFrame, old_shape: tuple[int, ...], policy: str = "reject") -> tuple[DataFrame, DataFrame]:
    """(on time, late): cells that fall in the old box break the nesting of snapshots; ``error`` raises on them."""
    late = batch.where(inside(old_shape))
    if policy == "error" and late.limit(1).count():
        raise ValueError("cells arrived inside the old box")
    return batch.where(~inside(old_shape)), late


class SliceCounter(StatefulProcessor):
    """Non-zeros of a slice as one value of state; a row for each slice that a batch touches."""

    def init(self, handle) -> None:
        self._nnz = handle.getValueState("nnz", "n long")

    def handleInputRows(self, key, rows, timerValues):
        import pandas as pd

        n = (self._nnz.get()[0] if self._nnz.exists() else 0) + sum(len(f) for f in rows)
        self._nnz.update((n,))
        yield pd.DataFrame({"slice": [key[0]], "nnz": [n]})

    def close(self) -> None:
        pass


def slice_counters(stream: DataFrame, key: str) -> DataFrame:
    """(slice, nnz) of the slices that a batch touches; the stream must run with ``STATE_STORE``."""
    ship_package(stream.sparkSession)
    return stream.select(key).groupBy(key).transformWithStateInPandas(SliceCounter(), "slice long, nnz long", "update", "None")


class IncrementalStream:
    """``foreachBatch`` handler: every micro-batch is a growth step, committed as a version.

    A batch whose version is there already is left alone, so a restart may repeat it.
    """

    def __init__(self, store: FactorStore, algo: decompose.IncrementalCP, keys: list, value, shape_of: Callable[[DataFrame], tuple[int, ...]], late: list | None = None):
        self.store, self.algo, self.keys, self.value, self.shape_of, self.late = store, algo, keys, value, shape_of, late if late is not None else []

    def __call__(self, batch: DataFrame, number: int) -> None:
        if self.store.exists(number):
            return
        prev = self.store.load(number - 1) if number and self.store.exists(number - 1) else None
        coo = from_table(batch, self.keys, self.value).persist()
        own = self.shape_of(coo)
        shape = tuple(max(a, b) for a, b in zip(own, prev.shape)) if prev else own
        if prev:
            coo, late = split_late(coo, prev.shape)
            self.late.append((number, late.count()))
        self.store.commit(number, self.algo.fit(coo, shape, prev))


def replay_by_box(spark: SparkSession, coo: DataFrame, shape, fractions=snapshots.STEPS) -> str:
    """Write the growth steps of a tensor as one file per step, in order, for a stream to read."""
    seq = snapshots.by_box_fraction(coo, shape, fractions)
    root = f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}/steps"
    for step in range(len(fractions)):
        snapshots.arrived(seq, step).coalesce(1).write.mode("append").parquet(root)
    return root
