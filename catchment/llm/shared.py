"""Scratch tables in the folder that driver and executors share, and small column helpers."""

from __future__ import annotations

import ctypes
import os
import re
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (``spark.checkpoint.dir``). Where it is unset, a temporary one in local mode, else an error: executors do not share a machine's folder."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (named or f"file://{tempfile.gettempdir()}/catchment-shared").rstrip("/")


def local_path(uri: str) -> str:
    """Path of a ``file:`` URI or a plain path; other schemes need a mount."""
    if uri.startswith("file:"):
        return "/" + uri.removeprefix("file:").lstrip("/")
    if "://" in uri:
        raise ValueError(f"{uri} is not on a mounted file system")
    return uri


_made: ContextVar[list[Scratch] | None] = ContextVar("made", default=None)


@contextmanager
def gathered() -> Iterator[list[Scratch]]:
    """The scratch folders that are made within, so that a caller who has written all results can drop them."""
    found: list[Scratch] = []
    token = _made.set(found)
    try:
        yield found
    finally:
        _made.reset(token)


class Scratch:
    """Tables written in the shared folder, so that a lost executor costs a re-read, not a recomputation.

    A lazy result may read them, so they stay until somebody who knows that it was written drops them; see ``gathered``.
    """

    def __init__(self, spark: SparkSession, label: str) -> None:
        self.spark, self.root = spark, f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        if (made := _made.get()) is not None:
            made.append(self)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def table(self, df: DataFrame, name: str) -> DataFrame:
        """Write ``df`` and return it as read back."""
        df.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, name: str = "") -> None:
        """Delete one table, or all of them."""
        at = self.spark._jvm.org.apache.hadoop.fs.Path(self.path(name) if name else self.root)
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)


def folder(path: str) -> None:
    os.makedirs(path, exist_ok=True)


def crc_mod(key: Column, modulus: int) -> Column:
    """Fold of a row: crc32 of its key as text, modulo ``modulus``."""
    return F.crc32(key.cast("string").cast("binary")) % F.lit(modulus)


#: Rows of an Arrow batch where the session has not chosen a number: batches of whole texts are large, and the JVM keeps what it once took for them.
BATCH_ROWS, DEFAULT_ROWS = 2000, "10000"


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of ``BATCH_ROWS`` rows from now on, unless the session asks for another number than the default."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(name, DEFAULT_ROWS) == DEFAULT_ROWS:
        spark.conf.set(name, BATCH_ROWS)


def pinned(spark: SparkSession, path: str, *columns: str) -> DataFrame:
    """The named columns of a Parquet table, whatever else it holds."""
    small_batches(spark)
    return spark.read.parquet(path).select(*columns)


def kept_rows(docs: DataFrame, text: str, keep: Callable[[list[str | None]], list[bool]], done: Callable[[], None] = lambda: None) -> DataFrame:
    """The rows, with all their columns, whose text ``keep`` marks; ``done`` ends a task. One scan, no shuffle."""
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(keep(batch.column(at).to_pylist()), pa.bool_()))
        done()

    return docs.mapInArrow(tidied(run), docs.schema)


Batches = Iterator[pa.RecordBatch]


def given_back() -> None:
    """Give memory that is no longer needed back to the system."""
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)


def tidied(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """``run``, after which a worker that lives on gives the memory it no longer needs back to the system."""

    def outer(batches: Batches) -> Batches:
        yield from run(batches)
        given_back()

    return outer


def tidied_group(run: Callable[..., pa.Table]) -> Callable[..., pa.Table]:
    """The same for a function of whole groups."""

    def one(group: pa.Table) -> pa.Table:
        found = run(group)
        given_back()
        return found

    def two(left: pa.Table, right: pa.Table) -> pa.Table:
        found = run(left, right)
        given_back()
        return found

    return two if run.__code__.co_argcount == 2 else one
