"""Stored indexes: postings in folders by slot and bucket, so that a cut reads the upper buckets of the lists it names only."""

from __future__ import annotations

import uuid

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .files import forget, shared_dir, stored
from .indexes import MOST_SLOTS, SLOT_ENTRIES, ListIndex, slot_of


def save_index(index: ListIndex, path: str, max_records: int = 5_000_000, slots: int | None = None) -> int:
    """Postings in one folder for each slot and bucket, clustered by list and rank within files; the number of slots.

    A long list's bucket is dealt over several tasks by rank, so no list is a hot key here either.
    """
    if slots is None:
        slots = min(MOST_SLOTS, 1 + index.postings.count() // SLOT_ENTRIES)
    piece = F.floor(F.col("rnk") / max_records)
    own = index.postings.withColumn("slot", slot_of(F.col("list_id"), slots))
    laid = own.repartition("slot", "bucket", piece).sortWithinPartitions("slot", "bucket", "list_id", "rnk")
    laid.write.option("maxRecordsPerFile", max_records).partitionBy("slot", "bucket").mode("overwrite").parquet(f"{path}/postings_{index.n_buckets}")
    return slots


def load_index(spark: SparkSession, path: str, n_buckets: int = 100, slots: int = 1) -> ListIndex:
    schema = "list_id string, item_id bigint, score double, score_u bigint, rnk int, slot int, bucket int"
    return ListIndex(spark.read.schema(schema).parquet(f"{path}/postings_{n_buckets}"), n_buckets, slots)


def stored_index(index: ListIndex, slots: int | None = None) -> ListIndex:
    """The index saved to the shared folder and loaded from it."""
    spark = index.postings.sparkSession
    path = f"{shared_dir(spark)}/listrank-core/{uuid.uuid4().hex}"
    return load_index(spark, path, index.n_buckets, save_index(index, path, slots=slots))


__all__ = ["forget", "load_index", "save_index", "shared_dir", "stored", "stored_index"]
