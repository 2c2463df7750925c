"""Windowed supports of event labels over a stream, and the same over a table.

In batch mode the watermark has no effect, so a stream read to its end gives the same rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

LATENESS = "1 hour"


def _timed(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATENESS)


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    w = F.window("ts", length)
    return _timed(events).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("opens"), "event_type", "n")


def sliding(events: DataFrame, length: str = "1 day", step: str = "6 hours") -> DataFrame:
    w = F.window("ts", length, step)
    return _timed(events).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("opens"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "8 hours") -> DataFrame:
    w = F.session_window("ts", gap)
    return _timed(events).groupBy(w, "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("opens"), "n")


def first_seen(events: DataFrame, keys: list[str]) -> DataFrame:
    """One row for each key within the watermark."""
    timed = _timed(events)
    return timed.dropDuplicatesWithinWatermark(keys) if events.isStreaming else timed.dropDuplicates(keys)


def aside_late(spark: SparkSession, folders: list[str], schema: StructType, out: str) -> DataFrame:
    """Folders that arrive one after the other: in each micro-batch, rows older than the watermark
    that all earlier batches have set go to a table of their own, under ``out``, for the next
    refresh; the others go to ``out``/rows. Returns the late rows."""
    known: dict[str, str | None] = {"newest": None}

    def fold(batch: DataFrame, number: int, at: int) -> None:
        on_time, late = split_late(batch, known["newest"]) if known["newest"] else (batch, batch.limit(0))
        late.write.mode("overwrite").parquet(f"{out}/late/folder={at}/batch={number}")
        on_time.write.mode("overwrite").parquet(f"{out}/rows/folder={at}/batch={number}")
        seen = batch.agg(F.max("ts").cast("string")).first()[0]
        known["newest"] = max(x for x in (known["newest"], seen) if x) if seen or known["newest"] else None

    for k, folder in enumerate(folders):
        stream = spark.readStream.schema(schema).parquet(folder)
        writer = stream.writeStream.option("checkpointLocation", f"{out}/progress/{k}").foreachBatch(lambda df, i, k=k: fold(df, i, k))
        writer.trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/late")


def split_late(events: DataFrame, newest: str) -> tuple[DataFrame, DataFrame]:
    """(in time, late): rows older than the watermark under the newest time seen go aside,
    to be folded in by the next refresh."""
    bound = F.lit(newest).cast("timestamp") - F.expr(f"INTERVAL {LATENESS}")
    late = F.col("ts").cast("timestamp") < bound
    return events.filter(~late), events.filter(late)
