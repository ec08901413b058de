"""Assignment while loading: each micro-batch goes through the one-pass state, which is stored by batch number."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import tokenise, tokens
from ..operators.onepass import State, assign_batch
from ..session import release, staged, with_row_id


def assign_stream(stream: DataFrame, keys: list[str], slots: int, folder: str, checkpoint: str, **options):
    """Start a query that writes the stream's rows with slot to folder/rows, and what each batch changed to folder/state.

    The state is a log of tables: a batch joins its own values to it and adds its entries. Rows and entries are written
    under the batch's number, so a batch that runs again reads what came before it and replaces what it wrote. The
    combinations of a batch's keys are assigned in their order, in one task.
    """
    def load(batch: DataFrame, number: int) -> None:
        spark, names = batch.sparkSession, tokens(keys)
        held = staged(batch, "micro-batch")
        flat = tokenise(held, keys)
        combos = with_row_id(flat.groupBy(*names).agg(F.count("*").alias("n")), names)
        before = State.empty(spark, slots)
        if number:
            log = spark.read.schema("version int, token string, slot int, rows long").option("basePath", f"{folder}/state").parquet(*[f"{folder}/state/batch={b}" for b in range(number)])
            last = {r.slot: r["rows"] for r in spark.read.parquet(f"{folder}/state/batch={number - 1}").where("token is null and slot >= 0").collect()}  # a row for each slot
            turn = spark.read.parquet(f"{folder}/state/batch={number - 1}").where("token is null and slot < 0").first()
            before = State(log.where("token is not null").select("version", "token", "slot"), [last[s] for s in range(slots)], int(turn["rows"]), number)
        got, after = assign_batch(combos, len(keys), slots, before, names, weighted=True, **options)
        chosen = combos.join(got.select("row_id", "slot"), "row_id").drop("row_id", "n")
        flat = tokenise(held, keys, [F.col(c) for c in held.columns])
        flat.join(chosen, names).drop(*names).write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")
        own = after.log.where(F.col("version") == after.version).select("version", "token", "slot", F.lit(None).cast("long").alias("rows"))
        loads = [(after.version, None, s, n) for s, n in enumerate(after.sizes)] + [(after.version, None, -1, after.pointer)]
        own.union(spark.createDataFrame(loads, own.schema)).write.mode("overwrite").parquet(f"{folder}/state/batch={number}")
        release(held)

    return stream.writeStream.foreachBatch(load).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(stream: DataFrame, time: str, width: str = "1 day", late: str = "1 day", slide: str | None = None, by: list[str] | None = None) -> DataFrame:
    """Rows of each tumbling or sliding window and group; rows later than late are dropped."""
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return stream.withWatermark(time, late).groupBy(w, *(by or [])).agg(F.count("*").alias("n"))


def session_counts(stream: DataFrame, time: str, gap: str, key: str, late: str = "1 day") -> DataFrame:
    return stream.withWatermark(time, late).groupBy(F.session_window(time, gap), key).agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame, keys: list[str], time: str, late: str = "1 day") -> DataFrame:
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)
