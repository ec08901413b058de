"""Shared folders, staged tables and byte helpers for the operators of this package."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from urllib.parse import urlparse

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession

#: ASCII upper case to lower case; other bytes stay.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def work_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir, or a temporary one where that is unset (tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        where = held.get() if held.isDefined() else None
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = "file://" + tempfile.mkdtemp(prefix="mklayout-")
        spark.sparkContext.setCheckpointDir(where)
    return where.rstrip("/")


_made: list[str] = []


def new_path(spark: SparkSession, name: str) -> str:
    """A path below work_dir that no other call gets."""
    _made.append(f"{work_dir(spark)}/{name}-{uuid.uuid4().hex}")
    return _made[-1]


def clear(spark: SparkSession) -> None:
    """Delete all that this process's operators have left below work_dir: for the end of a job, when no result is read any more."""
    while _made:
        delete_path(spark, _made.pop())


def staged(df: DataFrame, name: str) -> DataFrame:
    """df written as Parquet in the shared folder and read again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def release(*tables: DataFrame) -> None:
    """Delete the files behind tables that staged() made and nothing reads any more."""
    for df in tables:
        path = getattr(df, "staged_path", None)
        if path:
            delete_path(df.sparkSession, path)


def sweep(spark: SparkSession) -> None:
    """Let Spark drop shuffle files of tables that nothing refers to: it does so when the driver collects its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def open_fs(url: str) -> tuple[pafs.FileSystem, str]:
    """pyarrow's file system for a URL or local path, and the path in it (file, hdfs, s3, gs)."""
    parts = urlparse(url)
    if parts.scheme in ("", "file"):
        return pafs.LocalFileSystem(), parts.path
    return pafs.FileSystem.from_uri(url)


_kept: dict[str, object] = {}


def keep_only(owner: str, make=None) -> object:
    """What a Python worker keeps from task to task for one owner, made when first asked for.

    Spark uses workers again for other operators: what those kept is freed first, so that a job of many stages needs the
    memory of one.
    """
    if owner not in _kept:
        if _kept:
            _kept.clear()
            give_back()
        _kept[owner] = make() if make else None
    return _kept[owner]


def give_back() -> None:
    """Return what this process has freed to the system, where its allocators can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def tidy(run):
    """run, a function of batches, that gives its memory back when a task ends: Spark keeps several workers beside an executor's heap."""
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return wrapped


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def batch(columns: dict[str, object], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, schema.field(n).type) for n, x in columns.items()], schema=schema)


def utf8(text: str | None) -> bytes:
    """Text as UTF-8; null counts as empty."""
    return b"" if text is None else text.encode("utf-8", "surrogatepass")
