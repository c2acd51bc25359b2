"""Signatures over streams: OR is idempotent, so replays are harmless and batches merge in any order."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import synopsis
from ..scratch import shared_folder


def event_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """Files of events; the time stamps have no zone, which watermarks need."""
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def as_tuples(events: DataFrame) -> DataFrame:
    return events.select("ts", F.col("user_id").cast("string").alias("source_id"), F.concat_ws("|", "event_type", "props").alias("tuple_key"))


def running_signature(events: DataFrame, b: int = 256) -> DataFrame:
    """Update mode: the signature of each source so far."""
    return synopsis.build(as_tuples(events), b)


def window_coverage(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Approximate distinct tuples of each window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return as_tuples(events).withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n_events"), F.approx_count_distinct("tuple_key").alias("n_tuples")).select(F.col("w.start").alias("start"), "n_events", "n_tuples")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    grouped = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n_events"))
    return grouped.select("user_id", F.col("w.start").alias("start"), "n_events")


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def click_to_purchase(events: DataFrame, within: str = "1 hour", first: str = "click", second: str = "purchase") -> DataFrame:
    """Stream-stream interval join."""
    a = events.filter(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = events.filter(F.col("event_type") == second).select("user_id", F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    return a.join(b, (F.col("u") == F.col("user_id")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {within}")))


def merge_batches(stream: DataFrame, path: str, checkpoint: str, b: int = 256):
    """Sink: each micro-batch's signature is written under its id (a replay overwrites it); the store is the OR of all."""

    def put(batch: DataFrame, epoch: int) -> None:
        synopsis.build(as_tuples(batch), b).write.mode("overwrite").parquet(f"{path}/batch={epoch}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stored(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("source_id", "bucket").agg(F.bit_or("bits").alias("bits"))


def run_once(spark: SparkSession, df: DataFrame, name: str, mode: str) -> DataFrame:
    """The rows a finite stream gives, from tables in the shared folder: the last micro-batch's in complete mode, else those of all."""
    folder = f"{shared_folder(spark)}/stream-{name}"

    def put(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{'rows' if mode == 'complete' else f'rows/batch_{epoch}'}")

    df.writeStream.foreachBatch(put).option("checkpointLocation", f"{folder}/checkpoint").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(f"{folder}/rows")
