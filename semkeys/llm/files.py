"""Files of the shared folder, opened from Python on any executor."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a URI; a plain path or ``file:`` is local, others go by their scheme."""
    if "://" not in uri and not uri.startswith("file:"):
        return pafs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return pafs.FileSystem.from_uri(uri)


BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1000, "spark.sql.execution.arrow.maxBytesPerBatch": 8 << 20}


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """While jobs run inside, at most 1,000 rows and about 8 MB of text go to a Python worker at once; the session's settings come back after."""
    before = {name: spark.conf.get(name) for name in BATCH}
    for name, most in BATCH.items():
        spark.conf.set(name, str(most))
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.set(name, value)


Batches = Iterator[pa.RecordBatch]
#: What empties the caches that tasks of another kind have left in this Python worker.
CACHES: list[Callable[[], object]] = []


def empty_caches() -> None:
    for empty in CACHES:
        empty()


def give_back() -> None:
    """Return what this process has freed to the system."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc only
        trim(0)


def lean(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """``run``, after whose last batch the Python worker gives back what is free: it waits for its next task beside the JVM's work, and
    else keeps the most that any task has taken. ``CACHES`` go before."""

    def then_trim(batches: Batches) -> Batches:
        empty_caches()
        try:
            yield from run(batches)
        finally:
            give_back()

    return then_trim


def keep_rows(docs: DataFrame, test: Callable[[list[str | None]], list[bool]], column: str = "text", at_once: int = 256) -> DataFrame:
    """The rows of ``docs`` whose ``column`` passes, in the same columns. Batches go through Arrow; ``test`` sees ``at_once`` texts."""
    at = docs.columns.index(column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, at_once):
                part = whole.slice(i, at_once)
                good = pa.array(test(part.column(at).cast(pa.string()).to_pylist()), pa.bool_())
                if good.true_count:
                    yield part.filter(good)

    return docs.mapInArrow(lean(run), docs.schema)
