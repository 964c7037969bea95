"""The streaming twin: event baskets by window, appended as new blocks; supports add up."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def events(frame: DataFrame) -> DataFrame:
    """Events with a real timestamp (the tables' are without a zone, which watermarks refuse)."""
    return frame.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").where("ts is not null and user_id is not null and event_type is not null")


def read_stream(spark: SparkSession, folder: str, schema, files_a_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(folder)


def baskets(frame: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """(user_id, start, items): the distinct event types of a user's window or session."""
    x = events(frame)
    if frame.isStreaming:
        x = x.withWatermark("ts", delay)
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    g = x.groupBy("user_id", w.alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return g.select("user_id", F.col("w.start").alias("start"), "items")


def set_supports(b: DataFrame) -> DataFrame:
    """(itemset, support) of the exact item sets of windows; additive over batches."""
    return b.groupBy(F.concat_ws(",", "items").alias("itemset")).agg(F.count("*").alias("support"))


def append_supports(stream: DataFrame, target: str, checkpoint: str, **window):
    """Start the query: closed windows of each micro-batch become one partial-support file, in a
    folder named by the batch, so that a repeated batch replaces its own output."""
    def sink(batch: DataFrame, batch_id: int) -> None:
        set_supports(batch).write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return baskets(stream, **window).writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(sink).trigger(availableNow=True).start()


def total_supports(spark: SparkSession, target: str) -> DataFrame:
    return spark.read.parquet(target).groupBy("itemset").agg(F.sum("support").alias("support"))
