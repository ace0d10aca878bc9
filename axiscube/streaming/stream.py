"""Streams: each micro-batch is a layer of changes; layers are named by batch, so that a replay writes the same layer again."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from ..domain import CubeSpec
from ..operators.base import base_cube
from ..operators.update import layer_of
from ..sources.store import CubeStore, _fs


def file_stream(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def attach(stream: DataFrame, store: CubeStore, spec: CubeSpec, to_cells: Callable[[DataFrame], DataFrame], checkpoint: str, first_layer: int = 1) -> DataStreamWriter:
    """A writer that turns each batch of facts into changes and appends them as layer first_layer + batch. Late rows are changes like any other, so no
    watermark is needed and no state is kept."""

    def batch(df: DataFrame, number: int) -> None:
        changes = base_cube(to_cells(df), spec).persist()
        store.append(layer_of(changes, spec), first_layer + number)
        changes.unpersist()

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint)


def forget_last_batch(spark: SparkSession, checkpoint: str) -> None:
    """Take back the last commit of a stopped stream, as a failure between writing a batch and noting it would: the batch runs again when the stream starts."""
    fs, folder = _fs(spark, f"{checkpoint}/commits")
    done = sorted((s.getPath() for s in fs.listStatus(folder) if s.getPath().getName().isdigit()), key=lambda p: int(p.getName()))
    if done:
        fs.delete(done[-1], False)


def watermarked(events: DataFrame, late: str | None) -> DataFrame:
    """Watermarks are kept on instants, so times without a zone are read in the session's."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late) if late else events


def hourly(events: DataFrame, late: str | None = None) -> DataFrame:
    """Tumbling hours of each event type; `late` bounds state by a watermark for streams."""
    df = watermarked(events, late)
    return df.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("cents").alias("cents")).select(F.col("w.start").alias("start"), "event_type", "n", "cents")


def sliding(events: DataFrame, length: str = "2 hours", step: str = "1 hour", late: str | None = None) -> DataFrame:
    df = watermarked(events, late)
    return df.groupBy(F.window("ts", length, step).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("cents").alias("cents")).select(F.col("w.start").alias("start"), "event_type", "n", "cents")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """Sessions of each user, apart by `gap` without events."""
    df = watermarked(events, late)
    return df.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("cents").alias("cents")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "cents")


def once_each(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Events less those whose id came before, within the watermark."""
    return watermarked(events, late).dropDuplicatesWithinWatermark(["event_id"])


def with_labels(events: DataFrame, labels: DataFrame, on: str) -> DataFrame:
    """A stream joined with a static table of an axis's labels."""
    return events.join(labels, on, "left")


def running_totals(events: DataFrame) -> DataFrame:
    """Totals of each event type so far: update mode keeps one row of state a type."""
    return events.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


def rate_events(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """A stream of made-up events for trials, in the shape of the events table."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    kinds = F.array(*[F.lit(k) for k in ("click", "error", "purchase", "signup", "view")])
    return rate.select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), F.element_at(kinds, (F.pmod("value", F.lit(5)) + 1).cast("int")).alias("event_type"), F.pmod("value", F.lit(997)).alias("user_id"), (F.pmod("value", F.lit(100)) / 10).alias("value"))
