"""Posting lists from event streams: state holds raw sums, scores are normalised when a query asks.

A list's largest sum changes with every event, so scores cannot be state: each trigger writes the sums
that changed, and a query builds its lists from the latest sums.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.files import shared_dir
from ..sources.indexes import ListIndex, build_measure_index


def event_stream(spark: SparkSession, folder: str, file_filter: str, schema) -> DataFrame:
    """Parquet files of a folder as a stream, with an event time that watermarks accept."""
    raw = spark.readStream.schema(schema).option("pathGlobFilter", file_filter).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def running_sums(stream: DataFrame, item: str, descriptor: str, amount) -> DataFrame:
    """(list_id, item_id, a): sums so far, kept in the state store."""
    return stream.groupBy(F.col(descriptor).alias("list_id"), F.col(item).alias("item_id")).agg(F.sum(amount.cast("bigint")).alias("a"))


def windowed_sums(stream: DataFrame, item: str, descriptor: str, amount, length: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """The same for tumbling or sliding windows of event time; rows later than the watermark are dropped (and counted by Spark)."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(span, F.col(descriptor).alias("list_id"), F.col(item).alias("item_id")).agg(F.sum(amount.cast("bigint")).alias("a"))


def session_sums(stream: DataFrame, item: str, descriptor: str, amount, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """The same for sessions of an item that end after a gap."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), F.col(descriptor).alias("list_id"), F.col(item).alias("item_id")).agg(F.sum(amount.cast("bigint")).alias("a"))


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str = "15 minutes", late: str = "10 minutes") -> DataFrame:
    """Pairs of events of two streams with one key, the right one at most ``within`` after the left one."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("l_key"), F.col("ts").alias("l_ts"), F.col("event_id").alias("l_event"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("r_key"), F.col("ts").alias("r_ts"), F.col("event_id").alias("r_event"))
    return a.join(b, F.expr(f"l_key = r_key and r_ts >= l_ts and r_ts <= l_ts + interval {within}"))


def drain(frame: DataFrame, mode: str = "complete") -> DataFrame:
    """All that is there now, through the stream into files of the shared folder; nothing comes to the driver."""
    spark = frame.sparkSession
    path = f"{shared_dir(spark)}/listrank-streams/{uuid.uuid4().hex}"
    spark.createDataFrame([], frame.schema).write.parquet(f"{path}/rows")
    how = "overwrite" if mode == "complete" else "append"
    query = (
        frame.writeStream.outputMode(mode)
        .foreachBatch(lambda rows, _: rows.write.mode(how).parquet(f"{path}/rows"))
        .option("checkpointLocation", f"{path}/state")
        .trigger(availableNow=True)
        .start()
    )
    query.awaitTermination()
    return spark.read.schema(frame.schema).parquet(f"{path}/rows")


def index_of(sums: DataFrame, n_buckets: int = 100) -> ListIndex:
    """Lists of the latest sums (list_id, item_id, a)."""
    return build_measure_index(sums, F.col("item_id"), F.col("list_id"), F.col("a"), n_buckets)
