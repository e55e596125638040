"""Session helpers shared by every layer: durable staging of intermediate tables and worker imports."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_ROOT = Path(__file__).resolve().parent.parent
_SHIPPED: set[str] = set()


def staging_root(spark: SparkSession) -> str:
    """Shared folder for durable intermediates: ``spark.checkpoint.dir`` when the session names one.

    Without that setting a folder of this machine is set once for the context, if all of Spark runs on it;
    a cluster without the setting is an error, as its nodes share no folder that is known here.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not _one_machine(spark):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all nodes share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="growcp-"))
    return context.getCheckpointDir().rstrip("/")


def _one_machine(spark: SparkSession) -> bool:
    return spark.sparkContext.master.split("[")[0] == "local"


#: Setting by which a plan's shuffle files are deleted at its end, not when the driver's memory is next collected.
SHUFFLES_DELETED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Paths that ``stage`` has written in each open ``staged_paths`` block, the innermost last.
_OPEN: list[list[str]] = []


@contextmanager
def staged_paths() -> Iterator[list[str]]:
    """Collects the paths that ``stage`` writes inside, for ``discard`` once nothing reads them any more."""
    made: list[str] = []
    _OPEN.append(made)
    try:
        yield made
    finally:
        _OPEN.remove(made)


def discard(spark: SparkSession, paths: list[str]) -> None:
    """Delete folders made by ``stage``."""
    for path in paths:
        folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path).getParent()
        folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


def stage(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage, survives lost executors.

    The shuffle files of the plan, which nothing reads again, are deleted once it is written.
    """
    spark = df.sparkSession
    path = f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}/{name}"
    with runtime_setting(spark, SHUFFLES_DELETED, "true"):
        df.write.parquet(path)
    if _OPEN:
        _OPEN[-1].append(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_staged(df: DataFrame) -> None:
    """Delete the files behind a frame made by ``stage`` once nothing reads it any more."""
    spark = df.sparkSession
    jvm, files = spark.sparkContext._jvm, df.inputFiles()
    if files:
        path = jvm.org.apache.hadoop.fs.Path(files[0]).getParent().getParent()
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


@contextmanager
def runtime_setting(spark: SparkSession, key: str, value: str | None):
    """A session setting that may change at run time, put back afterwards; None leaves it as it is."""
    if value is None:
        yield
        return
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, before)


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in Python workers; on a cluster always, as its nodes have other folders."""
    seen = [os.path.abspath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p]
    if _one_machine(spark) and (str(_ROOT) in seen or os.getcwd() == str(_ROOT)):
        return
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    folder = tempfile.mkdtemp(prefix="growcp-")  # the driver's own, which serves the file to executors while it runs
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    archive = Path(folder) / "growcp.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for f in (_ROOT / "growcp").rglob("*.py"):
            z.write(f, f.relative_to(_ROOT))
    spark.sparkContext.addPyFile(str(archive))
    _SHIPPED.add(app)
