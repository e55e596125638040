"""Readers and writers of coordinate tensors and factors."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from growcp.operators.kernels import names
from growcp.operators.tensor import index, modes


def schema(order: int) -> str:
    return ", ".join([*(f"{index(n)} long" for n in range(1, order + 1)), "v double"])


def write_text(coo: DataFrame, path: str) -> None:
    """Lines ``i j k v``."""
    coo.select(F.concat_ws(" ", *modes(coo), "v").alias("value")).write.mode("overwrite").text(path)


def read_text(spark: SparkSession, path: str, order: int) -> DataFrame:
    parts = F.split("value", "[ \\t]+")
    return spark.read.text(path).select(*(parts[n - 1].cast("long").alias(index(n)) for n in range(1, order + 1)), parts[order].cast("double").alias("v"))


def write(coo: DataFrame, path: str, form: str) -> None:
    coo.write.mode("overwrite").format(form).save(path)


def read(spark: SparkSession, path: str, form: str, order: int) -> DataFrame:
    """csv, json, orc or parquet with the declared schema; nothing is inferred."""
    return spark.read.schema(schema(order)).format(form).load(path)


def write_snapshots(seq: DataFrame, path: str) -> None:
    """A store partitioned by arrival: reading one step opens that step's files alone."""
    seq.write.mode("overwrite").partitionBy("snap").parquet(path)


def read_snapshots(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_bucketed(blocks: DataFrame, name: str, path: str, buckets: int) -> None:
    """A table bucketed by block (or cell) and sorted by it and the first mode: joins by block read it without a shuffle."""
    at = "block" if "block" in blocks.columns else "cell"
    blocks.write.mode("overwrite").bucketBy(buckets, at).sortBy(at, index(1)).option("path", path).saveAsTable(name)


class FactorStore:
    """Versions of a model: a Parquet folder per mode, and a manifest that makes the version visible.

    A version without manifest does not exist; committing twice gives the same version, so a restarted run can
    repeat its last step.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), p

    def _manifest(self, version: int) -> str:
        return f"{self.path}/version={version}/manifest"

    def exists(self, version: int) -> bool:
        fs, p = self._fs(f"{self._manifest(version)}/_SUCCESS")
        return fs.exists(p)

    def commit(self, version: int, model) -> None:
        if self.exists(version):
            return
        for n in sorted(model.factors):
            model.frame(self.spark, n).write.mode("overwrite").parquet(f"{self.path}/version={version}/mode={n}")
        told = {"shape": list(model.shape), "rank": model.rank, "history": model.history}
        self.spark.createDataFrame([(json.dumps(told),)], "value string").coalesce(1).write.mode("overwrite").text(self._manifest(version))

    def load(self, version: int):
        from growcp.operators.decompose import LOCAL_FACTOR_BYTES, Model

        told = json.loads(self.spark.read.text(self._manifest(version)).first()[0])
        model = Model(tuple(told["shape"]), told["rank"], {}, told["history"])
        small = sum(model.shape) * model.rank * 8 <= LOCAL_FACTOR_BYTES
        for n in range(1, len(model.shape) + 1):
            rows = self.spark.read.parquet(f"{self.path}/version={version}/mode={n}")
            if small:
                t = rows.orderBy("idx").toPandas()
                rows = t[names(model.rank)].to_numpy(float)
            model.factors[n] = rows
        return model
