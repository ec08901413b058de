"""Shared folders, staged tables and session settings of the engine."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


_staged: list[str] = []


def work_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset (tests)."""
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


def staged(df: DataFrame, name: str = "staged") -> DataFrame:
    """df written as Parquet in the shared folder and read again."""
    path = f"{work_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _staged.append(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(*tables: DataFrame) -> None:
    """Delete the files behind staged tables that nothing reads any more."""
    for df in tables:
        if path := getattr(df, "staged_path", None):
            delete_path(df.sparkSession, path)


def clear(spark: SparkSession) -> None:
    """Delete every table that this process has staged: for the end of a job, when no result is read any more."""
    while _staged:
        delete_path(spark, _staged.pop())


def configure(spark: SparkSession) -> None:
    """Session-wide: let joins on (slot, key) use slot partitioning alone, so clean halves need no exchange."""
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")


def with_row_id(df: DataFrame, order: list[str] | None = None, name: str = "row_id") -> DataFrame:
    """Dense row numbers from 0 in a total order (all columns after order), by a range sort and partition offsets; staged."""
    columns = [*(order or []), *[c for c in df.columns if c not in (order or [])]]
    mid = staged(df.orderBy(*columns).withColumn("_m", F.monotonically_increasing_id()), "rows")
    part, place = F.shiftright("_m", 33), F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))
    counts = sorted((r.p, r.n) for r in mid.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())  # a row for each partition
    offsets, at = [], 0
    for p, n in counts:
        offsets.append((p, at))
        at += n
    base = F.broadcast(df.sparkSession.createDataFrame(offsets or [(0, 0)], "_p long, _base long"))
    return mid.join(base, part == F.col("_p")).withColumn(name, place + F.col("_base")).drop("_m", "_p", "_base")
