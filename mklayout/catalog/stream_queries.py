"""Streams: assignment while loading, windows, sessions and duplicates. Inputs are files of the events table, in order of time."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from ..operators.exceptions import with_flags
from ..plans import rewrite
from ..plans.rewrite import LayoutFrame
from ..session import work_dir
from ..sources import tables
from ..streaming import assign
from .inputs import SLOTS
from .registry import query


def files(spark, sf_dir, parts: int = 4) -> tuple[DataFrame, str]:
    """A stream of the events in order of time, a file a trigger, and a folder for what it writes."""
    folder = f"{work_dir(spark)}/stream-{uuid.uuid4().hex}"
    events = tables.read(spark, sf_dir, "events")
    events.repartitionByRange(parts, "ts").sortWithinPartitions("ts").write.parquet(f"{folder}/in")
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    return stream, folder


def finished(started) -> None:
    started.awaitTermination()
    if started.exception():
        raise started.exception()


def collected(spark, stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """What a streaming query gives when all files have been read: its rows, or the last state of each group."""
    schema = stream.schema

    def store(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={number}")

    finished(stream.writeStream.outputMode(mode).foreachBatch(store).option("checkpointLocation", f"{folder}/check").trigger(availableNow=True).start())
    return spark.read.schema(StructType([*schema.fields, StructField("batch", IntegerType())])).parquet(f"{folder}/out")


@query("stream__assign_then_agg", "SELECT user_id, count(*) AS n FROM events GROUP BY 1")
def assign_then_aggregate(spark, sf_dir):
    """Rows get their slots while they are loaded; the table is queried as any layout."""
    keys = ["user_id", "event_type"]
    stream, folder = files(spark, sf_dir)
    finished(assign.assign_stream(stream, keys, SLOTS, f"{folder}/out", f"{folder}/check"))
    rows = spark.read.parquet(f"{folder}/out/rows").drop("batch")
    return rewrite.agg_split(LayoutFrame(with_flags(rows, keys), keys, SLOTS), ["user_id"], [F.count("*").alias("n")])


@query("stream__assign_keeps_state", "SELECT CAST(0 AS BIGINT) AS faults, count(*) AS rows, CAST(4 AS BIGINT) AS batches FROM events")
def assign_keeps_state(spark, sf_dir):
    """Across micro-batches the state's last entries are what the rows say: a value in one slot has it, one in several is marked."""
    keys = ["user_id", "event_type"]
    stream, folder = files(spark, sf_dir)
    finished(assign.assign_stream(stream, keys, SLOTS, f"{folder}/out", f"{folder}/check"))
    rows = spark.read.parquet(f"{folder}/out/rows")
    log = spark.read.parquet(f"{folder}/out/state").where("token is not null")
    state = log.groupBy("token").agg(F.max_by("slot", "version").alias("held"))
    token = lambda k, i: F.concat(F.lit(f"{i}:="), F.col(k).cast("string"))
    spans = [rows.groupBy(token(k, i).alias("token")).agg(F.min("slot").alias("lo"), F.max("slot").alias("hi")) for i, k in enumerate(keys)]
    want = spans[0].union(spans[1]).select("token", F.when(F.col("lo") == F.col("hi"), F.col("lo")).otherwise(-1).alias("want"))
    faults = want.join(state, "token", "full").agg(F.count_if(~F.col("want").eqNullSafe(F.col("held"))).alias("faults"))
    return faults.crossJoin(rows.agg(F.count("*").alias("rows"), F.count_distinct("batch").alias("batches")))  # two single rows


@query("stream__windowed_counts", "SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def windowed_counts(spark, sf_dir):
    """Days and event types, from the stream's updates: the last state of each window is its count."""
    stream, folder = files(spark, sf_dir)
    counts = assign.windowed_counts(stream.withColumn("ts", F.col("ts").cast("timestamp")), "ts", "1 day", "100 days", by=["event_type"])
    got = collected(spark, counts.select(F.col("window.start").alias("day"), "event_type", "n"), folder, "update")
    return got.groupBy(F.col("day").cast("timestamp_ntz").alias("day"), "event_type").agg(F.max_by("n", "batch").alias("n"))


@query("stream__sliding_counts", "SELECT day, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS day FROM events) GROUP BY 1")
def sliding_counts(spark, sf_dir):
    """Windows of two days, each day one."""
    stream, folder = files(spark, sf_dir)
    counts = assign.windowed_counts(stream.withColumn("ts", F.col("ts").cast("timestamp")), "ts", "2 days", "100 days", slide="1 day")
    got = collected(spark, counts.select(F.col("window.start").alias("day"), "n"), folder, "update")
    return got.groupBy(F.col("day").cast("timestamp_ntz").alias("day")).agg(F.max_by("n", "batch").alias("n"))


@query("stream__sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 DAY THEN 1 ELSE 0 END AS new FROM events),
 s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS number FROM g) SELECT user_id, count(*) AS n FROM s GROUP BY user_id, number""")
def sessions(spark, sf_dir):
    """Sessions of a user end after two days without an event."""
    stream, folder = files(spark, sf_dir)
    # one more file of late events closes the last sessions
    far = tables.read(spark, sf_dir, "events").limit(1).withColumn("ts", F.expr("timestamp_ntz'2100-01-01 00:00:00'")).withColumn("user_id", F.lit(-1).cast(stream.schema["user_id"].dataType))
    counts = assign.session_counts(stream.withColumn("ts", F.col("ts").cast("timestamp")), "ts", "2 days", "user_id", "400 days")
    started = lambda: collected(spark, counts.select("user_id", "n"), folder)
    started()
    far.write.mode("append").parquet(f"{folder}/in")
    return started().where("user_id >= 0").select("user_id", "n")


@query("stream__deduplicated", "SELECT count(*) AS rows, count(DISTINCT event_id) AS events FROM events")
def deduplicated(spark, sf_dir):
    """A file that is delivered twice counts once."""
    stream, folder = files(spark, sf_dir)
    tables.read(spark, sf_dir, "events").where("event_id % 5 = 0").write.mode("append").parquet(f"{folder}/in")
    once = assign.deduplicated(stream.withColumn("ts", F.col("ts").cast("timestamp")), ["event_id"], "ts", "400 days")
    return collected(spark, once, folder).agg(F.count("*").alias("rows"), F.count_distinct("event_id").alias("events"))
