"""Scratch tables in the folder that driver and executors share.

Iterative plans cut their lineage by writing a Parquet table and reading it back. The folder comes
from ``spark.checkpoint.dir``; only where the session names none and runs on one machine (tests, a laptop)
is a local one made.
"""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

#: Scratch tables have no success mark, and on a mounted folder no checksum files: for each Hadoop would start a process.
PLAIN = {"mapreduce.fileoutputcommitter.marksuccessfuljobs": "false", "fs.file.impl": "org.apache.hadoop.fs.RawLocalFileSystem", "fs.file.impl.disable.cache": "true"}

_own: dict[str, str] = {}
_inside: ContextVar[list[str] | None] = ContextVar("_inside", default=None)


def shared_root(spark: SparkSession) -> str:
    """URI of the shared scratch folder of this session."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    set_at_runtime = spark.sparkContext._jsc.sc().getCheckpointDir()
    if set_at_runtime.isDefined():
        return set_at_runtime.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = "file://" + tempfile.mkdtemp(prefix="semkeys-")
        delete_on_exit(spark, _own[app])
    return _own[app]


def new_path(spark: SparkSession, tag: str) -> str:
    """A fresh folder URI below the shared root, deleted when the driver's JVM ends."""
    path = f"{shared_root(spark)}/semkeys-{tag}-{uuid.uuid4().hex}"
    delete_on_exit(spark, path)
    if (made := _inside.get()) is not None:
        made.append(path)
    return path


@contextmanager
def released(spark: SparkSession) -> Iterator[None]:
    """Delete at the end all scratch folders that are made inside; what is to stay gets its path before."""
    made: list[str] = []
    token = _inside.set(made)
    try:
        yield
    finally:
        _inside.reset(token)
        release(spark, *made)


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def delete_on_exit(spark: SparkSession, path: str) -> None:
    fs, p = _fs(spark, path)
    fs.mkdirs(p)
    fs.deleteOnExit(p)


def release(spark: SparkSession, *paths: str) -> None:
    """Delete scratch folders whose rows no later plan reads."""
    for path in paths:
        fs, p = _fs(spark, path)
        fs.delete(p, True)


def save(df: DataFrame, path: str) -> DataFrame:
    """Write ``df`` as Parquet to ``path`` and return a frame that reads it back."""
    df.write.mode("overwrite").options(**PLAIN).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cut(df: DataFrame, tag: str = "cut") -> DataFrame:
    """``df`` with its lineage replaced by a table in the shared folder."""
    return save(df, new_path(df.sparkSession, tag))


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of frames that nothing refers to any more: it does so when the driver collects garbage,
    which a driver with little to do may leave until the disks of the executors are full."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
