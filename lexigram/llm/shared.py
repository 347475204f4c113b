"""Shared storage, materialisation and table access for the operators of this subpackage.

Everything that must outlive a task goes below the folder that the cluster names in
``spark.checkpoint.dir``; a temporary folder is used only where that setting is absent (tests).
"""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import os
import shutil
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIR: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor and the driver can reach."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _OWN_DIR:
        _OWN_DIR[app] = tempfile.mkdtemp(prefix="lexigram-")
        atexit.register(shutil.rmtree, _OWN_DIR[app], ignore_errors=True)
    return _OWN_DIR[app]


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh folder name (not yet created) in shared storage, below one of this application."""
    return f"{shared_dir(spark)}/lexigram/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder of shared storage, through the file system that the cluster has for it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def discard(*tables: DataFrame | None) -> None:
    """Delete materialised tables that nothing reads any more."""
    for df in tables:
        if df is not None and getattr(df, "stored_at", None):
            remove(df.sparkSession, df.stored_at)


def clear(spark: SparkSession) -> None:
    """Delete all that this application wrote to shared storage; call it when no result is read any more."""
    remove(spark, f"{shared_dir(spark)}/lexigram/{spark.sparkContext.applicationId}")


def materialize(df: DataFrame, tag: str, codec: str = "snappy") -> DataFrame:
    """Write ``df`` to shared storage once and return the table read back: cuts lineage, survives lost executors.

    Many small tables are better off with the default codec, which keeps no native state per file; ``zstd`` is for whole texts.
    """
    spark = df.sparkSession
    path = scratch(spark, tag)
    df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bounded_batches(spark: SparkSession, rows: int = 256) -> None:
    """Keep Arrow batches small, since single texts may be very long (a runtime setting, not a start-up one)."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


_FORGET: list[Callable[[], None]] = []
_OWNER = [""]


def forgettable(f: Callable[[], None]) -> Callable[[], None]:
    """Register what drops a worker's memos."""
    _FORGET.append(f)
    return f


def release_memory(memos: bool = True) -> None:
    """At the end of a task: give back what Arrow and the C library keep for later, since workers live on.

    Memos of other operators go too, unless the task is of the operator that uses them.
    """
    for forget in _FORGET if memos else ():
        forget()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def claim(owner: str) -> None:
    """At the start of a task: drop what tasks of another operator left in this worker, which lives on from task to task."""
    if _OWNER[0] != owner:
        _OWNER[0] = owner
        release_memory()


def text_or_empty(col: str = "text"):
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


class Store:
    """A folder in shared storage, reachable from the driver and every worker through Arrow's file systems."""

    def __init__(self, uri: str):
        self.uri = uri
        self.fs, self.path = pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")

    def make(self) -> Store:
        self.fs.create_dir(self.path, recursive=True)
        return self

    def local(self, name: str) -> str | None:
        """A path that can be memory-mapped, where the store is mounted; else None."""
        return f"{self.path}/{name}" if isinstance(self.fs, pafs.LocalFileSystem) else None

    def write(self, name: str, chunks) -> None:
        """Write under a private name, then rename: a retried or speculative task leaves one whole file."""
        own = f"{self.path}/.{name}.{uuid.uuid4().hex}"
        with self.fs.open_output_stream(own) as out:
            for chunk in chunks:
                out.write(chunk)
        self.publish(own, name)

    def private(self, name: str) -> tuple[str, object]:
        own = f"{self.path}/.{name}.{uuid.uuid4().hex}"
        return own, self.fs.open_output_stream(own)

    def publish(self, own: str, name: str) -> None:
        to = f"{self.path}/{name}"
        if isinstance(self.fs, pafs.LocalFileSystem):
            os.replace(own, to)
            return
        if self.fs.get_file_info(to).type != pafs.FileType.NotFound:
            self.fs.delete_file(to)
        self.fs.move(own, to)

    def read(self, name: str, offset: int = 0, length: int | None = None) -> bytes:
        """A byte range of a file."""
        with self.fs.open_input_file(f"{self.path}/{name}") as f:
            f.seek(offset)
            return f.read(length) if length is not None else f.read()

    def size(self, name: str) -> int:
        return self.fs.get_file_info(f"{self.path}/{name}").size
