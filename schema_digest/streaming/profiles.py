"""Profiles of a stream: histograms, windowed entropies, sessions, and edge statistics as rows arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.profile import entropy_of_counts


def event_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def timely(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def histogram(events: DataFrame, column: str) -> DataFrame:
    """A running histogram; its state grows with the distinct values, which a value-hash filter bounds."""
    return events.groupBy(F.col(column).cast("string").alias("value")).count()


def windowed_counts(events: DataFrame, column: str, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    return timely(events).groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), column).count()


def windowed_entropy(counts: DataFrame) -> DataFrame:
    return counts.groupBy("window").agg(entropy_of_counts(F.col("count")).alias("entropy"))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return timely(events).groupBy(F.session_window("ts", gap), "user_id").count()


def distinct_events(events: DataFrame) -> DataFrame:
    return timely(events).dropDuplicatesWithinWatermark(["event_id"])


def edge_counts(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Joined tuples of the stream with a static table, so far."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id")), "user_id").groupBy().agg(F.count(F.lit(1)).alias("j"))


def drift(counts: DataFrame, usual: float, most: float) -> DataFrame:
    """Of windowed counts (a batch of closed windows) those windows whose entropy is more than `most` away from the usual one."""
    return windowed_entropy(counts).where(F.abs(F.col("entropy") - usual) > most)


def run_alarms(counts: DataFrame, usual: float, most: float, sink: str, checkpoint: str):
    """Writes the windows that drift, each once: all counts of a window come in the one batch in which the watermark passes its end."""
    return run_profile(counts, sink, checkpoint, "append", lambda batch: drift(batch, usual, most))


def run_profile(counts: DataFrame, sink: str, checkpoint: str, mode: str = "update", then=lambda batch: batch):
    """Writes each batch's rows to a folder of its own, so that a batch that is replayed replaces itself; with updates the last row of a value is its count. Returns the finished query."""

    def merge(batch: DataFrame, number: int) -> None:
        then(batch).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    query = counts.writeStream.outputMode(mode).foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query
